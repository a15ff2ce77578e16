"""Corpus operators: whole-text operations over tables of documents or pages, one module each."""
