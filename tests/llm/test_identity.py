"""Words and windows that differ stay different: structured words, forced hash collisions, equal rows."""

import hashlib
import math
import re
import time

import numpy as np
import pyarrow as pa
import pytest

from ngraph.llm import jaccard, packing, secrets, substrings, textkernel, token_files, tokens


def alternating(n, flip=False):
    """Thue-Morse word of n letters, or its complement: equal under sums of powers modulo a power of two."""
    return "".join("ab"[(i.bit_count() + flip) % 2] for i in range(n))


@pytest.mark.parametrize("n", [1024, 2048])
def test_structured_words_differ(spark, n):
    a, b = alternating(n), alternating(n, True)
    rng = np.random.default_rng(n)
    rest = [f"w{x}" for x in rng.integers(0, 9000, 59)]
    frame = spark.createDataFrame([(1, a), (2, b), (3, " ".join([a, *rest])), (4, " ".join([b, *rest[:48], b])), (5, " ".join(a)), (6, " ".join(b))], "doc_id long, text string")
    classes = {r["doc_key"]: r["component"] for r in jaccard.joined(frame, n=4, percent=85)[0].collect()}
    assert classes[1] != classes[2]
    gone = {r["doc_key"]: r["n_removed"] for r in substrings.deduplicated(frame).collect()}
    assert gone[4] == 0 and gone[3] == 0
    from tokenizers import Tokenizer

    path = tokens.public_path("byte_bpe_50k.json")
    ids, bounds = tokens.Encoder(path).encode(pa.array([a, b, f"{a} {b}"]))
    plain = Tokenizer.from_file(path)
    for i, text in enumerate((a, b, f"{a} {b}")):
        assert ids[bounds[i] : bounds[i + 1]].tolist() == plain.encode(text, add_special_tokens=False).ids
    one, two, again = (textkernel.Words(textkernel.Texts(pa.array([" ".join(x)]))) for x in (a, b, a))
    assert textkernel.run_hashes(one.hash, n)[0] != textkernel.run_hashes(two.hash, n)[0]
    assert textkernel.run_hashes(one.hash, n)[0] == textkernel.run_hashes(again.hash, n)[0]


def test_encoder_does_not_trust_hashes(monkeypatch):
    from tokenizers import Tokenizer

    monkeypatch.setattr(tokens, "byte_hash", lambda texts, start, end: (end - start).astype(np.uint64) % np.uint64(3))
    path = tokens.public_path("word_bpe_49k.json")
    plain, ours = Tokenizer.from_file(path), tokens.Encoder(path)
    for texts in (["one two six ten", "é one", ""], ["ten six two one", "two one more word here"], ["one", "quite another"]):
        ids, bounds = ours.encode(pa.array(texts))
        for i, t in enumerate(texts):
            assert ids[bounds[i] : bounds[i + 1]].tolist() == plain.encode(t, add_special_tokens=False).ids


def test_runs_by_doubling_tell_windows_apart():
    rng = np.random.default_rng(0)
    words = rng.integers(0, 3, 4000)
    hashes = textkernel.mix(words.astype(np.uint64) + np.uint64(1))
    for n in (1, 2, 3, 5, 7, 13, 25):
        got = textkernel.run_hashes(hashes, n)
        assert len(got) == len(words) - n + 1
        by_hash, by_words = {}, {}
        for i, h in enumerate(got.tolist()):
            key = tuple(words[i : i + n].tolist())
            assert by_hash.setdefault(h, key) == key and by_words.setdefault(key, h) == h


def test_equal_rows_are_dealt_over_groups(spark):
    frame = spark.createDataFrame([(1, "the same row again")] * 400, "doc_id long, text string")
    rows = packing.packed(frame, tokens.public_path("word_bpe_49k.json"), 1, group_docs=50).collect()
    assert len(rows) == 400 and len({r["sequence_id"] // packing.WINDOWS_A_GROUP for r in rows}) > 2


def test_token_files_hold_the_same_bytes_again(spark, tmp_path):
    rows = [(7, f"text {i} of one id") for i in range(40)] + [(None, "b"), (None, "a"), (3, None), (3, "")]
    sums = []
    for turn, order in enumerate((rows, rows[::-1])):
        folder = f"file://{tmp_path}/{turn}"
        token_files.write(spark.createDataFrame(order, "doc_id long, text string").repartition(3), folder, tokens.public_path("byte_bpe_50k.json"), 0).collect()
        sums.append(sorted(hashlib.sha256(p.read_bytes()).hexdigest() for p in (tmp_path / str(turn)).glob("*.arrow")))
    assert sums[0] == sums[1]


def test_added_spans_equal_a_plain_scan(spark):
    def digest(i):
        return hashlib.sha256(str(i).encode()).hexdigest()

    import base64

    rng = np.random.default_rng(4)
    texts = {}
    for i in range(60):
        words = ["".join(rng.choice(list("etaoinshr"), int(rng.integers(2, 24)))) for _ in range(40)]
        words[5] = base64.b64encode(bytes.fromhex(digest(i))).decode()[: int(rng.integers(14, 40))]
        words[9] = f"token={digest(i)[:20]}"
        words[20] = "customer_account_repository_manager"
        texts[i] = " ".join(words)
    frame = spark.createDataFrame([*texts.items(), (900, None), (901, "")], "doc_id long, text string")
    model = secrets.fitted(spark, frame)
    rows, base, every = secrets.scanned(frame, model)
    m = len(secrets.ALPHABET) + 1
    place = {c: i + 1 for i, c in enumerate(secrets.ALPHABET)}
    found = 0
    for r in rows.collect():
        text = texts.get(r["doc_id"]) or ""
        expected = {tuple(s) for s in r[base]}
        for t in re.finditer(secrets.TOKEN, text):
            ratio = sum(model[place.get(x, 0) * m + place.get(y, 0)] for x, y in zip(t[0], t[0][1:]))
            assert not math.isnan(ratio)
            if ratio >= secrets.LEAST_RATIO and not any(s < t.end() and t.start() < e for s, _, e in r[base]):
                expected.add((t.start(), 3, t.end()))
                found += 1
        assert {tuple(s) for s in r[every]} == expected
    assert found >= 30


def test_many_matches_in_one_text_take_linear_time(spark):
    def seconds(n):
        frame = spark.createDataFrame([(1, " ".join(f"password=hunter{i % 9000}" for i in range(n)))], "doc_id long, text string")
        start = time.time()
        (r,) = secrets.scanned(frame, [0.0] * 65 * 65)[0].select("base_spans").collect()
        assert len(r[0]) == n and r[0][-1]["end"] == len(frame.first()["text"])
        return time.time() - start

    seconds(100)
    assert seconds(80_000) < 8 * seconds(20_000) + 2
