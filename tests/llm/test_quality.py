"""Quality verdicts against plain Python on the same measures; thresholds do not depend on order."""

import collections
import math

import numpy as np
import pyarrow as pa

from ngraph.llm import quality


def rows_of(groups=3, each=70):
    rng = np.random.default_rng(8)
    out = []
    for g in range(groups):
        for i in range(each + 10 * g):
            words = [f"{'x' * int(rng.integers(1, 6 + 2 * g))}{',' * int(rng.random() < 0.05 * g)}" for _ in range(int(rng.integers(12, 200)))]
            if i % 17 == 0:
                words = [f"{w}##" for w in words]
            out.append((1000 * g + i, " ".join(words) + "\nend of it all\n" * (1 + i % 3), "en" if g < 2 else "fr", f"s{g}"))
    out += [(9000, "a lonely text of a small group with some twelve words in it", "en", "rare"), (9001, None, None, None), (9002, "", "xx", None), (9003, "only one of its language and source " * 3, "zz", "s")]
    return out


def brute(rows):
    measures = quality.measure_texts(pa.array([r[1] for r in rows], pa.string()))
    value = {m: np.asarray(measures[m], float) for m in (*quality.MEASURES, *quality.SIZES)}
    failed = (measures["n_words"] < 10) | (100 * measures["n_repeat_words"] > 20 * measures["n_words"])
    keys = [((r[2] or ""), (r[3] or "")) for r in rows]

    def quantiles(members, m):
        bins = sorted(math.floor(math.log(v) / math.log1p(quality.BIN)) if v > 0 else -math.inf for v in value[m][members])
        at = [bins[max(0, math.ceil(q * len(bins)) - 1)] for q in quality.TAILS]
        return [math.exp((b + 0.5) * math.log1p(quality.BIN)) if b > -math.inf else 0.0 for b in at]

    kept = []
    for i, key in enumerate(keys):
        good = np.flatnonzero(~failed)
        members = [j for j in good if keys[j] == key]
        if len(members) < quality.MIN_ROWS:
            members = [j for j in good if keys[j][0] == key[0]]
        if len(members) < quality.MIN_ROWS:
            members = list(good)
        ok = not failed[i]
        for m, (unit, event, low) in quality.MEASURES.items():
            q = quantiles(members, m)
            one = (q[1] if event is None else event) / max(1.0, min(value[unit][i], max(1.0, quantiles(members, unit)[1])))
            ok &= value[m][i] <= q[1] + quality.SPREAD * max(q[2] - q[1], one)
            ok &= not low or value[m][i] >= q[1] - quality.SPREAD * max(q[1] - q[0], one)
        kept.append(bool(ok))
    return {r[0]: k for r, k in zip(rows, kept, strict=True)}


def test_verdicts_equal_plain_python(spark):
    rows = rows_of()
    frame = spark.createDataFrame(rows, "doc_id long, text string, lang string, source string")
    judged, verdict = quality.judged(frame)
    got = {r["doc_id"]: r[verdict]["kept"] for r in judged.collect()}
    assert got == brute(rows)
    counts = collections.Counter(got.values())
    assert counts[False] >= 12 and counts[True] >= 180


def test_thresholds_do_not_depend_on_order(spark):
    rows = rows_of()
    schema = "doc_id long, text string, lang string, source string"
    a = quality.thresholds(spark.createDataFrame(rows, schema).repartition(7)).orderBy("g_lang", "g_source").collect()
    b = quality.thresholds(spark.createDataFrame(rows[::-1], schema).repartition(2)).orderBy("g_lang", "g_source").collect()
    assert a == b
    assert len({r["mark_rate_high"] for r in a}) >= 3


def test_toxicity_separates_held_out_rows(spark):
    from ngraph.llm import queries

    rows = queries.op2_toxicity(spark, "/root/testdata/sf0.01").toPandas()
    labels = spark.read.parquet("/root/testdata/sf0.01/labels.parquet").toPandas()
    held = rows[rows["held_out"]].merge(labels, on="doc_id")
    y, rank = held["toxic"].to_numpy(), held["score"].rank().to_numpy()
    area = (rank[y == 1].sum() - (y == 1).sum() * ((y == 1).sum() + 1) / 2) / ((y == 1).sum() * (y == 0).sum())
    clean = held[(y == 0)]["predicted"]
    assert len(held) > 30 and area > 0.7 and clean.mean() < 0.15
