"""Benchmark decontamination with a positional inverted index, in DataFrame expressions only.

The index of training documents has one posting (term, document, position) per word. Benchmark items are cut
into windows of WINDOW consecutive words. For every window the ANCHORS rarest terms, by their counts over all
documents, are looked up, rarest first: the postings of the first give candidate places (position less the
term's offset in the window), and those of the next ones, adjusted likewise, are intersected with them. Only
terms that some window uses as an anchor get postings, and a window with a term that no document has is
dropped at once. What survives is compared word by word with the document, which gives exact matches.
`proximity` finds items all of whose rarest terms occur near one another, in any order.

Defined results: null texts have no words and match nothing; rows that share a doc_id, null included, are each
compared with their own text; empty tables give no matches; other columns pass through untouched.
"""

from __future__ import annotations

import string

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from ngraph.llm.common import fresh, materialise, maybe_broadcast

WINDOW = 10
ANCHORS = 3
# Fixed value: what separates words, once A-Z are lowered.
SEPARATORS = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
#: Windows, terms and document ids (under 200 bytes each) up to which their tables are broadcast.
BROADCAST_ROWS = 500_000
_NO_ID = -(2**63)


def words_of(text: Column) -> Column:
    """Words of a text: runs of a-z, 0-9 and non-ASCII characters, A-Z lowered."""
    lowered = F.translate(F.coalesce(text, F.lit("")), string.ascii_uppercase, string.ascii_lowercase)
    return F.array_remove(F.split(lowered, SEPARATORS), "")


def _key(column: Column) -> Column:
    return F.coalesce(column.cast("long"), F.lit(_NO_ID))


def windows_of(benchmark: DataFrame, *, item: str = "item_id", text: str = "text", window: int = WINDOW, least: int = 1) -> DataFrame:
    """Distinct windows of items of `least` words or more: window_id, words, size, items (ids, as strings, that contain it)."""
    words = benchmark.where(F.col(item).isNotNull()).select(F.col(item).cast("string").alias("item"), words_of(F.col(text)).alias("w")).where(F.size("w") >= max(1, least))
    size = F.least(F.lit(window), F.size("w"))
    starts = F.sequence(F.lit(1), F.size("w") - size + 1)
    each = words.select("item", F.explode(F.transform(starts, lambda s: F.slice(F.col("w"), s, size))).alias("words"))
    each = each.groupBy("words").agg(F.collect_set("item").alias("items"))
    return each.select(F.monotonically_increasing_id().alias("window_id"), "words", F.size("words").alias("size"), "items")


def postings(documents: DataFrame, terms: DataFrame, *, key: str = "doc_id", text: str = "text") -> DataFrame:
    """The index's rows for the given terms: term_id, doc_key, position (from 0). `terms`: term, term_id."""
    each = documents.select(_key(F.col(key)).alias("doc_key"), F.posexplode(words_of(F.col(text))).alias("position", "term"))
    return each.join(terms, "term").select("term_id", "doc_key", "position")


def term_counts(documents: DataFrame, terms: DataFrame, text: str = "text") -> DataFrame:
    """How often each of the terms occurs in all documents; absent ones are left out."""
    return documents.select(F.explode(words_of(F.col(text))).alias("term")).join(terms, "term").groupBy("term").agg(F.count("*").alias("n"))


def anchored(windows: DataFrame, counts: DataFrame, anchors: int = ANCHORS) -> DataFrame:
    """Windows all of whose terms occur, with their rarest terms: anchors = [(term_id, offset)], rarest first.

    Anchors of one window are different terms as far as it has that many."""
    each = windows.select("window_id", F.posexplode("words").alias("offset", "term")).join(counts, "term", "left")
    ranked = each.groupBy("window_id").agg(F.array_sort(F.collect_list(F.struct("n", "term", "offset"))).alias("terms"), F.count("n").alias("known"), F.count("*").alias("all"))
    ranked = ranked.where(F.col("known") == F.col("all"))
    first = F.filter(F.col("terms"), lambda t, i: (i == 0) | (t["term"] != F.element_at(F.col("terms"), F.greatest(i, F.lit(1)))["term"]))
    return ranked.select("window_id", F.slice(first, 1, anchors).alias("anchors"))


def candidates(documents: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", window: int = WINDOW, anchors: int = ANCHORS, least: int = 1) -> tuple[DataFrame, DataFrame]:
    """Places (doc_key, start, window_id) where a window's rarest terms stand as in the window; and the windows."""
    windows = materialise(windows_of(benchmark, item=item, text=item_text, window=window, least=least), "benchmark-windows")
    n_windows = windows.count()
    terms = windows.select(F.explode("words").alias("term")).distinct()
    counts = materialise(term_counts(documents, maybe_broadcast(terms, n_windows * window, BROADCAST_ROWS), text), "term-counts")
    chosen = materialise(anchored(windows, counts, anchors).select("window_id", F.transform("anchors", lambda a: F.struct(F.xxhash64(a["term"]).alias("term_id"), a["offset"].alias("offset"), a["term"].alias("term"))).alias("anchors")), "window-anchors")
    used = chosen.select(F.explode("anchors").alias("a")).select("a.term", "a.term_id").distinct()
    index = materialise(postings(documents, maybe_broadcast(used, n_windows * anchors, BROADCAST_ROWS), key=key, text=text), "postings")
    small = lambda df: maybe_broadcast(df, n_windows, BROADCAST_ROWS)
    at = lambda i: F.get("anchors", F.lit(i))
    first = chosen.select("window_id", "anchors", at(0)["term_id"].alias("term_id"), at(0)["offset"].alias("offset"))
    found = index.join(small(first), "term_id").select("doc_key", (F.col("position") - F.col("offset")).alias("start"), "window_id", "anchors").where("start >= 0")
    for i in range(1, anchors):
        posting = index.select(F.col("term_id").alias("next_term"), F.col("doc_key").alias("next_doc"), F.col("position").alias("next_position"))
        more = found.where(F.size("anchors") > i)
        kept = more.join(posting, (at(i)["term_id"] == F.col("next_term")) & (F.col("doc_key") == F.col("next_doc")) & (F.col("start") + at(i)["offset"] == F.col("next_position")), "left_semi")
        found = kept.unionByName(found.where(F.size("anchors") <= i))
    return found.select("doc_key", "start", "window_id"), windows


def _covered(hits: Column) -> Column:
    """Positions inside the union of [start, start + size) of hits sorted by start."""
    kind = "struct<to:int,n:long>"
    step = lambda a, h: F.struct(F.greatest(a["to"], h["start"] + h["size"]).alias("to"), (a["n"] + F.greatest(F.lit(0), h["start"] + h["size"] - F.greatest(a["to"], h["start"]))).alias("n")).cast(kind)
    return F.aggregate(hits, F.struct(F.lit(0).alias("to"), F.lit(0).alias("n")).cast(kind), step)["n"]


def matched(documents: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", **parameters) -> tuple[DataFrame, str]:
    """documents with one struct column (its name is returned): n_words, hits [(start, size, items)], n_hit, item_ids."""
    places, windows = candidates(documents, benchmark, key=key, text=text, **parameters)
    places = places.join(maybe_broadcast(windows, windows.count(), BROADCAST_ROWS), "window_id")
    grouped = materialise(places.groupBy("doc_key").agg(F.collect_list(F.struct("start", "size", "words", "items")).alias("places")), "phrase-places")
    ids = grouped.select("doc_key")
    near = maybe_broadcast(ids, grouped.count(), BROADCAST_ROWS)
    doc_key, body, spots, verdict = fresh(documents, "doc_key", "doc_words", "doc_places", "benchmark_hits")
    rows = documents.withColumn(doc_key, _key(F.col(key)))
    inside = rows.join(near.withColumnRenamed("doc_key", doc_key), doc_key, "left_semi")
    outside = rows.join(near.withColumnRenamed("doc_key", doc_key), doc_key, "left_anti")
    kind = T._parse_datatype_string("struct<n_words:long,hits:array<struct<start:int,size:int,items:array<string>>>,n_hit:long,item_ids:array<string>>")
    some = inside.join(grouped.withColumnsRenamed({"doc_key": doc_key, "places": spots}), doc_key).withColumn(body, words_of(F.col(text)))
    exact = F.filter(F.col(spots), lambda p: F.slice(F.col(body), p["start"] + 1, p["size"]) == p["words"])
    hits = F.array_sort(F.transform(exact, lambda p: F.struct(p["start"].alias("start"), p["size"].alias("size"), p["items"].alias("items"))))
    some = some.withColumn(spots, hits)
    names = F.array_sort(F.array_distinct(F.flatten(F.transform(F.col(spots), lambda h: h["items"]))))
    some = some.withColumn(verdict, F.struct(F.size(body).cast("long").alias("n_words"), F.col(spots).alias("hits"), _covered(F.col(spots)).alias("n_hit"), names.alias("item_ids")).cast(kind))
    none = outside.withColumn(verdict, F.struct(F.size(words_of(F.col(text))).cast("long").alias("n_words"), F.array().alias("hits"), F.lit(0).alias("n_hit"), F.array().alias("item_ids")).cast(kind))
    keep = [*documents.columns, verdict]
    return some.select(*keep).unionByName(none.select(*keep)), verdict


def clean(documents: DataFrame, benchmark: DataFrame, **parameters) -> DataFrame:
    """The documents without any hit, with their own columns."""
    rows, verdict = matched(documents, benchmark, **parameters)
    return rows.where(F.col(verdict)["n_hit"] == 0).drop(verdict)


def proximity(documents: DataFrame, benchmark: DataFrame, *, key: str = "doc_id", text: str = "text", item: str = "item_id", item_text: str = "text", anchors: int = ANCHORS, slop: int = 20) -> DataFrame:
    """(doc_key, item, start): places of an item's rarest term with its next rarest ones within `slop` words, in any order."""
    items = benchmark.where(F.col(item).isNotNull()).select(F.col(item).cast("string").alias("item"), F.array_distinct(words_of(F.col(item_text))).alias("words")).where(F.size("words") > 0)
    terms = items.select(F.explode("words").alias("term")).distinct()
    n = items.count()
    counts = materialise(term_counts(documents, maybe_broadcast(terms, n * 1000, BROADCAST_ROWS), text), "term-counts")
    each = items.select("item", F.explode("words").alias("term")).join(counts, "term")
    chosen = each.groupBy("item").agg(F.slice(F.array_sort(F.collect_list(F.struct("n", "term"))), 1, anchors).alias("terms"))
    used = chosen.select("item", F.posexplode("terms").alias("rank", "t")).select("item", "rank", F.col("t.term").alias("term"))
    ids = used.select("term", F.xxhash64("term").alias("term_id")).distinct()
    index = materialise(postings(documents, maybe_broadcast(ids, n * anchors, BROADCAST_ROWS), key=key, text=text), "postings")
    tagged = index.join(used.withColumn("term_id", F.xxhash64("term")), "term_id")
    bins = F.array(F.floor(F.col("position") / slop) - 1, F.floor(F.col("position") / slop), F.floor(F.col("position") / slop) + 1)
    anchor = tagged.where("rank = 0").select("doc_key", "item", F.col("position").alias("start"), F.floor(F.col("position") / slop).alias("bin"))
    other = tagged.where("rank > 0").select("doc_key", "item", "rank", "position", F.explode(bins).alias("bin"))
    near = anchor.join(other, ["doc_key", "item", "bin"]).where(F.abs(F.col("position") - F.col("start")) <= slop)
    wanted = used.groupBy("item").agg((F.count("*") - 1).alias("wanted"))
    found = near.groupBy("doc_key", "item", "start").agg(F.count_distinct("rank").alias("got")).join(wanted, "item").where("got = wanted").select("doc_key", "item", "start")
    alone = anchor.join(wanted.where("wanted = 0"), "item", "left_semi").select("doc_key", "item", "start")
    return found.unionByName(alone)


ORACLE = r"""
WITH t AS (SELECT doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM documents),
b AS (SELECT item_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') AS w FROM benchmark),
bw AS (SELECT item_id, least(10, len(w)) AS k, w[s + 1 : s + least(10, len(w))] AS win FROM (SELECT item_id, w, unnest(range(0, len(w) - least(10, len(w)) + 1)) AS s FROM b WHERE len(w) > 0)),
dw AS (SELECT doc_id, s, k, w[s + 1 : s + k] AS win FROM (SELECT doc_id, w, k, unnest(range(0, len(w) - k + 1)) AS s FROM t, (SELECT DISTINCT k FROM bw) WHERE len(w) >= k)),
m AS (SELECT doc_id, s, k, item_id FROM dw JOIN bw USING (k, win)),
h AS (SELECT doc_id, count(DISTINCT p) AS n_hit FROM (SELECT doc_id, unnest(range(s, s + k)) AS p FROM m) GROUP BY doc_id),
i AS (SELECT doc_id, count(*) AS n_items, string_agg(item, ',' ORDER BY item) AS items FROM (SELECT DISTINCT doc_id, CAST(item_id AS VARCHAR) AS item FROM m) GROUP BY doc_id)
SELECT doc_id, CAST(len(w) AS BIGINT) AS n_words, CAST(coalesce(n_hit, 0) AS BIGINT) AS n_hit, CAST(coalesce(n_items, 0) AS BIGINT) AS n_items,
       sha256(coalesce(items, '')) AS items_sha256, coalesce(n_hit, 0) > 0 AS contaminated
FROM t LEFT JOIN h USING (doc_id) LEFT JOIN i USING (doc_id)
"""
