"""Quality rules with adaptive thresholds.

Every document gets a few whole-text measures. For each (language, source) a mergeable quantile sketch of each
measure gives its median and tails: counts of logarithmic bins (relative width BIN), so merging is adding and the same
rows give the same thresholds in any order. A document is rejected when a measure lies further above (or below) its
group's median than `spread` times the larger of the group's own tail on that side (80th percentile less median, or
median less 20th) and what one event - a symbol, a repeated line, a repeated word - adds to a text of the group's
median size, or of its own where that is smaller. A fifth of a group may be junk without widening its bounds. Groups
of fewer than `min_rows` documents take the merged sketch of their language, and small languages that of everything.
Two map passes over the text, one small aggregation, and a join with one row per group; no text is shuffled.

Defined results: null text, language or source count as empty; an empty table gives no rows and no
thresholds; repeated rows and ids are each judged by themselves; other columns pass through untouched.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ngraph.llm.common import fresh, materialise, maybe_broadcast, with_column
from ngraph.llm.textkernel import Texts, Words, byte_hash, lines, mix, repeats

#: measure -> (what its size is counted in, what one event adds to the measure times that size, whether low values are
#: rejected too). A null event is one more word of mean length; a repeat of one window touches ten words.
MEASURES = {
    "mean_word": ("n_words", None, True),
    "symbol_rate": ("n_words", 1, False),
    "dup_line_rate": ("n_lines", 1, False),
    "repeat_rate": ("n_words", 10, False),
    "stutter_rate": ("n_words", 1, False),
    "upper_rate": ("n_bytes", 1, False),
    "mark_rate": ("n_bytes", 1, False),
}
SIZES = ("n_words", "n_lines", "n_bytes")
LONGS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "n_lines", "n_bytes")
#: Quantiles that give a group's lower tail, middle and upper tail.
TAILS = (0.2, 0.5, 0.8)
COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")
SPREAD = 7.0
MIN_ROWS = 50
#: Relative width of a sketch's bins, and the bin of zero.
BIN = 0.01
_ZERO = -(1 << 30)
#: Threshold rows (one a group, about 200 bytes) up to which they are broadcast.
BROADCAST_GROUPS = 100_000

_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True
_UPPER = np.zeros(256, bool)
_UPPER[65:91] = True
_MARK = np.zeros(256, bool)
_MARK[[*range(33, 48), *range(58, 65), *range(91, 97), *range(123, 127)]] = True


def measure_texts(column: pa.Array, window: int = 5) -> dict[str, np.ndarray]:
    """Counts and rates of each text; see COUNTS and MEASURES."""
    texts = Texts(column)
    words = Words(texts)
    data = texts.data
    n_words = words.count
    out = {"n_words": n_words, "word_chars": texts.per_text(words.inside & ((data & 0xC0) != 0x80)), "n_symbols": texts.per_text(_SYMBOL[data])}
    start, end, doc = lines(texts)
    filled = np.concatenate([[0], np.cumsum(words.inside)])
    with_word = filled[end] > filled[start]
    start, end, doc = start[with_word], end[with_word], doc[with_word]
    salt = np.uint64(0x9E3779B97F4A7C15)
    _, again = repeats(mix(byte_hash(texts, start, end) + doc.astype(np.uint64) * salt))
    out["n_dup_lines"] = np.bincount(doc[again], minlength=texts.n)
    at, hashes = words.windows(window)
    more, _ = repeats(mix(hashes + words.doc[at].astype(np.uint64) * salt))
    out["n_repeat_words"] = words.per_text(words.covered(at[more], window))
    per_word = np.maximum(n_words, 1).astype(float)
    out["mean_word"] = out["word_chars"] / per_word
    out["symbol_rate"] = out["n_symbols"] / per_word
    out["n_lines"], out["n_bytes"] = np.bincount(doc, minlength=texts.n), texts.per_text(words.inside)
    out["dup_line_rate"] = out["n_dup_lines"] / np.maximum(out["n_lines"], 1)
    out["repeat_rate"] = out["n_repeat_words"] / per_word
    stutter = np.zeros(len(words.start), bool)
    stutter[1:] = (words.hash[1:] == words.hash[:-1]) & (words.doc[1:] == words.doc[:-1])
    out["stutter_rate"] = words.per_text(stutter) / per_word
    size = np.maximum(out["n_bytes"], 1)
    out["upper_rate"] = texts.per_text(_UPPER[data]) / size
    out["mark_rate"] = texts.per_text(_MARK[data]) / size
    return out


_KIND = "struct<" + ",".join([*(f"{c}:long" for c in LONGS), *(f"{m}:double" for m in MEASURES)]) + ">"


def measured(documents: DataFrame, name: str, text: str = "text") -> DataFrame:
    """documents with a struct column `name` of all counts and rates."""

    def run(piece: pa.RecordBatch) -> pa.Array:
        got = measure_texts(piece.column(text))
        arrays = [pa.array(np.asarray(got[c], np.int64)) for c in LONGS] + [pa.array(np.asarray(got[m], np.float64)) for m in MEASURES]
        return pa.StructArray.from_arrays(arrays, [*LONGS, *MEASURES])

    return with_column(documents, name, _KIND, run, text)


def base_failed(m):
    """The fixed rules that hold everywhere: under 10 words, or over a fifth of the words in repeated windows."""
    return (m["n_words"] < 10) | (100 * m["n_repeat_words"] > 20 * m["n_words"])


def _bin(value):
    return F.when(value > 0, F.floor(F.log(value) / float(np.log1p(BIN))).cast("int")).otherwise(F.lit(_ZERO))


def _value(bin_):
    """Middle of a bin."""
    return F.when(bin_ > _ZERO, F.exp((bin_ + 0.5) * float(np.log1p(BIN)))).otherwise(F.lit(0.0))


def sketches(rows: DataFrame, m, keys: list[str]) -> DataFrame:
    """(keys, measure, bin, n): the bins of every measure and size, by group; merging is adding n."""
    each = F.explode(F.array(*(F.struct(F.lit(x).alias("measure"), _bin(m[x].cast("double")).alias("bin")) for x in (*MEASURES, *SIZES)))).alias("at")
    return rows.select(*keys, each).groupBy(*keys, "at.measure", "at.bin").agg(F.count("*").alias("n"))


def quantiles(sketch: DataFrame, keys: list[str], tag: str) -> DataFrame:
    """One row a group: n_tag, and q_tag, a map from each measure and size to its TAILS quantiles."""
    by = [*keys, "measure"]
    merged = sketch.groupBy(*by, "bin").agg(F.sum("n").alias("n"))
    within = Window.partitionBy(*by)
    ranked = merged.withColumn("upto", F.sum("n").over(within.orderBy("bin"))).withColumn("all", F.sum("n").over(within))
    least = [F.min(F.when(F.col("upto") >= F.lit(q) * F.col("all"), F.col("bin"))) for q in TAILS]
    each = ranked.groupBy(*by).agg(F.max("all").alias("all"), F.array(*map(_value, least)).alias("q"))
    return each.groupBy(*keys).agg(F.max("all").alias(f"n_{tag}"), F.map_from_entries(F.collect_list(F.struct("measure", "q"))).alias(f"q_{tag}"))


def thresholds(documents: DataFrame, *, lang: str = "lang", source: str = "source", text: str = "text", spread: float = SPREAD, min_rows: int = MIN_ROWS) -> DataFrame:
    """One row per (language, source): of each measure the median (_mid), tails (_below, _above) and median size (_size), from
    merged sketches, and the bounds (_low, _high) of a text of that size.

    Rows failing the fixed rules are left out of the sketches, so that junk does not widen the bounds."""
    slim = documents.select(F.coalesce(F.col(lang).cast("string"), F.lit("")).alias("g_lang"), F.coalesce(F.col(source).cast("string"), F.lit("")).alias("g_source"), F.col(text).alias("text"))
    rows = measured(slim, "m").where(~base_failed(F.col("m")))
    sketch = materialise(sketches(rows, F.col("m"), ["g_lang", "g_source"]), "quality-sketches")
    joined = quantiles(sketch, ["g_lang", "g_source"], "own").join(quantiles(sketch, ["g_lang"], "lang"), "g_lang").withColumn("g_one", F.lit(1))
    joined = joined.join(F.broadcast(quantiles(sketch, [], "all").withColumn("g_one", F.lit(1))), "g_one")  # one row
    joined = joined.withColumn("q", F.when(F.col("n_own") >= min_rows, F.col("q_own")).when(F.col("n_lang") >= min_rows, F.col("q_lang")).otherwise(F.col("q_all")))
    pick = lambda x: F.element_at("q", F.lit(x))
    out = [F.col("g_lang"), F.col("g_source")]
    for m, (unit, _, _) in MEASURES.items():
        q = pick(m)
        out += [q[1].alias(f"{m}_mid"), (q[1] - q[0]).alias(f"{m}_below"), (q[2] - q[1]).alias(f"{m}_above"), F.greatest(pick(unit)[1], F.lit(1.0)).alias(f"{m}_size")]
    found = joined.select(*out)
    bounds = [x.alias(f"{m}_{side}") for m in MEASURES for x, side in zip(reach(found, m, found[f"{m}_size"], spread), ("low", "high"), strict=True)]
    return found.select("*", *bounds)


def reach(bounds: DataFrame, m: str, size, spread: float = SPREAD):
    """Lowest and highest value of a measure that pass in a text of this size, given its group's row of thresholds."""
    _, event, low = MEASURES[m]
    mid = bounds[f"{m}_mid"]
    one = (mid if event is None else F.lit(float(event))) / F.greatest(F.lit(1.0), F.least(size.cast("double"), bounds[f"{m}_size"]))
    below = mid - spread * F.greatest(bounds[f"{m}_below"], one) if low else F.lit(float("-inf"))
    return below, mid + spread * F.greatest(bounds[f"{m}_above"], one)


def judged(documents: DataFrame, *, lang: str = "lang", source: str = "source", text: str = "text", spread: float = SPREAD, **parameters) -> tuple[DataFrame, str]:
    """documents with one struct column (its name is returned): counts, rates, base_failed, kept."""
    bounds = materialise(thresholds(documents, lang=lang, source=source, text=text, spread=spread, **parameters), "quality-bounds")
    bounds = maybe_broadcast(bounds, bounds.count(), BROADCAST_GROUPS)
    m, verdict, gl, gs = fresh(documents, "m", "quality_verdict", "g_lang", "g_source")
    bounds = bounds.withColumnsRenamed({"g_lang": gl, "g_source": gs})
    rows = measured(documents, m, text)
    keys = (F.coalesce(rows[lang].cast("string"), F.lit("")) == bounds[gl]) & (F.coalesce(rows[source].cast("string"), F.lit("")) == bounds[gs])
    got = F.col(m)
    inside = F.lit(True)
    for name, (unit, _, _) in MEASURES.items():
        inside &= F.coalesce(got[name].between(*reach(bounds, name, got[unit], spread)), F.lit(True))
    failed = base_failed(got)
    joined = rows.join(bounds, keys, "left").withColumn(verdict, F.struct(*(got[c].alias(c) for c in (*COUNTS, *MEASURES)), failed.alias("base_failed"), (~failed & inside).alias("kept")))
    return joined.select(*(rows[c] for c in documents.columns), F.col(verdict)), verdict


def kept(documents: DataFrame, **parameters) -> DataFrame:
    """The documents that pass, with their own columns."""
    rows, verdict = judged(documents, **parameters)
    return rows.where(F.col(verdict)["kept"]).drop(verdict)
