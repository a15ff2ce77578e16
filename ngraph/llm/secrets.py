"""Secret scans in DataFrame expressions only.

Three fixed rules give the base spans. Beside them, two character Markov models (first-order, additive
smoothing), one of random strings and one of ordinary identifiers, are trained from labelled samples and
compared by log-likelihood ratio on every long token: tokens far likelier under the random model are added.
The models are one array of 65 x 65 log ratios, a bounded literal inside the plan.

A match's place comes from splitting the text by its own pattern: piece lengths and match lengths add up to
code-point offsets. Defined results: null text counts as empty and has no spans; repeated rows are scanned
each by itself; an empty table gives no rows; other columns, whatever their names, pass through.
"""

from __future__ import annotations

import math

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.llm.common import fresh

# The base patterns and the least lengths of what they match.
ASSIGN = r"""(?i)(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)"""
ACCESS = r"AKIA[A-Z0-9]+"
HEX = r"[0-9a-f]{24,}"
ASSIGN_MIN, ACCESS_MIN = 6, 20
#: Tokens that the Markov models look at.
TOKEN = r"[A-Za-z0-9+/_=-]{16,}"
ALPHABET = "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/_"
#: Log-likelihood ratio (nats) from which a token counts as random: prior odds of about one in a million.
LEAST_RATIO = 14.0
SMOOTHING = 0.5
#: Generated random strings of each form in the default labelled sample (the documented bound of that sample).
RANDOM_STRINGS = 4000
#: Words that the generated ordinary identifiers of the default sample are made of.
PARTS = "access account action active address amount array available balance batch buffer cache category channel client column command config content context count current customer database default description directory document element error event example feature field file filter format function group handler header history image index information instance interface item language length level library license line list local location manager message method model module name network number object operation option order output page parameter parent password path pattern payment position process product profile project property query range record reference region request resource response result return route sample schema score search section select sequence server service session setting source state status storage string style system table target template text thread time title token total type update user value vector version view visible warning width window".split()
KINDS = ("assign", "access", "hex", "random")
_SPANS = "array<struct<start:int,rank:int,end:int>>"


def _bound(value: Column, body) -> Column:
    """body(value), with the value computed once."""
    return F.transform(F.array(value), body)[0]


_FOUND = "array<struct<start:int,rank:int,end:int,size:int>>"


def _located(text: Column, pattern: str, matches: Column, group: Column | None, rank: int) -> Column:
    """Array of (start, rank, end, size of the group) of a pattern's matches in a text.

    Offsets are running sums in two levels: within chunks of about the cube root of twice the number of matches, and over the chunks."""
    kind = f"struct<at:int,got:{_FOUND}>"
    sums = "struct<at:int,got:array<int>>"

    def step(acc, x):
        start = acc["at"] + F.char_length(x["p"])
        end = start + F.char_length(x["m"])
        return F.struct(end.alias("at"), F.array_append(acc["got"], F.struct(start.alias("start"), F.lit(rank).alias("rank"), end.alias("end"), F.char_length(x["g"]).alias("size"))).alias("got")).cast(kind)

    def of_chunks(chunks):
        lengths = F.transform(chunks, lambda c: F.aggregate(c, F.lit(0), lambda acc, x: acc + F.char_length(x["p"]) + F.char_length(x["m"])))
        add = lambda acc, n: F.struct((acc["at"] + n).alias("at"), F.array_append(acc["got"], acc["at"]).alias("got")).cast(sums)
        before = F.aggregate(lengths, F.struct(F.lit(0).alias("at"), F.array().alias("got")).cast(sums), add)["got"]
        inside = lambda z: F.aggregate(z["c"], F.struct(z["b"].alias("at"), F.array().alias("got")).cast(kind), step)["got"]
        return F.flatten(F.transform(F.arrays_zip(chunks.alias("c"), before.alias("b")), inside))

    def of_rows(rows):
        n = F.size(rows)
        width = F.greatest(F.lit(16), F.ceil(F.pow(2.0 * n, F.lit(1 / 3))).cast("int"))
        starts = F.sequence(F.lit(1), n, width)
        return F.when(n > 0, _bound(F.transform(starts, lambda at: F.slice(rows, at, F.least(width, n - at + 1))), of_chunks)).otherwise(F.array().cast(_FOUND))

    def zipped(found):
        pieces = F.slice(F.split(text, pattern, -1), 1, F.greatest(F.size(found), F.lit(1)))
        rows = F.arrays_zip(pieces.alias("p"), found.alias("m"), (found if group is None else group).alias("g"))
        return F.when(F.size(found) > 0, _bound(rows, of_rows)).otherwise(F.array().cast(_FOUND))

    return _bound(matches, zipped)


def _plain(spans: Column) -> Column:
    return F.transform(spans, lambda s: F.struct(s["start"].alias("start"), s["rank"].alias("rank"), s["end"].alias("end")))


def base_spans(text: Column) -> Column:
    """Spans of the three fixed rules, by start and then rule."""
    assign = _located(text, ASSIGN, F.regexp_extract_all(text, F.lit(ASSIGN), F.lit(0)), F.regexp_extract_all(text, F.lit(ASSIGN), F.lit(2)), 0)
    access = _located(text, ACCESS, F.regexp_extract_all(text, F.lit(ACCESS), F.lit(0)), None, 1)
    runs = _located(text, HEX, F.regexp_extract_all(text, F.lit(HEX), F.lit(0)), None, 2)
    return F.array_sort(F.concat(_plain(F.filter(assign, lambda s: s["size"] >= ASSIGN_MIN)), _plain(F.filter(access, lambda s: s["size"] >= ACCESS_MIN)), _plain(runs)))


def _pair(token: Column, i: Column) -> Column:
    """Index of the bigram at i in the flat table; characters outside the alphabet share place 0."""
    at = lambda k: F.instr(F.lit(ALPHABET), F.substring(token, k, F.lit(1)))
    return at(i) * (len(ALPHABET) + 1) + at(i + 1)


def labelled_sample(documents: DataFrame, text: str = "text", strings: int = RANDOM_STRINGS) -> DataFrame:
    """Default labelled sample (value, is_random).

    Ordinary: every long token of the corpus without digits, and as many identifiers made of PARTS as there are random
    strings. Random: what the fixed rules for keys and hexadecimal runs find in the corpus, and `strings` digests in each
    of five spellings."""
    spark = documents.sparkSession
    ordinary = documents.select(F.explode(F.regexp_extract_all(F.coalesce(F.col(text), F.lit("")), F.lit(TOKEN), F.lit(0))).alias("value")).where(~F.col("value").rlike("[0-9]")).withColumn("is_random", F.lit(False))
    h = F.sha2(F.col("id").cast("string"), 512)
    b64 = F.base64(F.unhex(F.substring(h, 1, 48)))
    b36 = F.concat(F.conv(F.substring(h, 1, 14), 16, 36), F.conv(F.substring(h, 20, 14), 16, 36), F.conv(F.substring(h, 40, 14), 16, 36))
    random = spark.range(strings).select(F.explode(F.array(b64, F.translate(b64, "+/", "-_"), b36, F.lower(b36), F.substring(h, 1, 40))).alias("value")).withColumn("is_random", F.lit(True))
    part = lambda k: F.element_at(F.array(*map(F.lit, PARTS)), (F.pmod(F.crc32(F.concat(F.col("id").cast("string"), F.lit(f"/{k}")).cast("binary")), F.lit(len(PARTS))) + 1).cast("int"))
    names = spark.range(strings).select(part(0).alias("a"), part(1).alias("b"), part(2).alias("c"), (F.col("id") % 100).cast("string").alias("n"))
    a, b, c, n = map(F.col, "abcn")
    forms = F.array(F.concat_ws("_", a, b, c), F.concat(F.initcap(a), F.initcap(b), F.initcap(c)), F.concat_ws("-", a, b, c), F.upper(F.concat_ws("_", a, b, c)), F.concat(F.concat_ws("/", a, b, c), n))
    made = names.select(F.explode(forms).alias("value")).withColumn("is_random", F.lit(False))
    body = F.coalesce(F.col(text), F.lit(""))
    keys = F.filter(F.regexp_extract_all(body, F.lit(ACCESS), F.lit(0)), lambda x: F.char_length(x) >= ACCESS_MIN)
    ruled = documents.select(F.explode(F.concat(keys, F.regexp_extract_all(body, F.lit(HEX), F.lit(0)))).alias("value")).withColumn("is_random", F.lit(True))
    return ordinary.unionByName(made).unionByName(random).unionByName(ruled)


def train(samples: DataFrame, smoothing: float = SMOOTHING) -> list[float]:
    """Log ratios of next-character probabilities, random over ordinary, for each pair of characters.

    Only the bigram counts, at most 2 x 66 x 66, come to the driver."""
    m = len(ALPHABET) + 1
    pairs = samples.where(F.char_length("value") >= 2).select("is_random", F.explode(F.transform(F.sequence(F.lit(1), F.char_length("value") - 1), lambda i: _pair(F.col("value"), i))).alias("pair"))
    counts = [[smoothing] * (m * m), [smoothing] * (m * m)]
    for r in pairs.groupBy("is_random", "pair").count().collect():
        counts[int(r["is_random"])][r["pair"]] += r["count"]
    out = []
    for first in range(m):
        rows = [c[first * m : (first + 1) * m] for c in counts]
        totals = [sum(r) for r in rows]
        out += [math.log(rows[1][k] / totals[1]) - math.log(rows[0][k] / totals[0]) for k in range(m)]
    return out


def ratio(token: Column, model: list[float]) -> Column:
    """Log-likelihood ratio of a token's characters after its first."""
    table = F.lit(model)
    return F.aggregate(F.sequence(F.lit(1), F.char_length(token) - 1), F.lit(0.0), lambda acc, i: acc + F.element_at(table, _pair(token, i) + 1))


def scanned(documents: DataFrame, model: list[float], text: str = "text", least: float = LEAST_RATIO) -> tuple[DataFrame, str, str]:
    """documents with the base spans and all spans, arrays of (start, rank in KINDS, end); their names are returned."""
    base, tokens, odd, every = fresh(documents, "base_spans", "long_tokens", "odd_tokens", "all_spans")
    body = F.coalesce(F.col(text), F.lit(""))
    rows = documents.withColumn(base, base_spans(body)).withColumn(tokens, F.regexp_extract_all(body, F.lit(TOKEN), F.lit(0)))
    rows = rows.withColumn(odd, F.array_distinct(F.filter(F.col(tokens), lambda t: ratio(t, model) >= least)))
    located = _located(body, TOKEN, F.col(tokens), F.transform(F.col(tokens), lambda t: F.when(F.array_contains(F.col(odd), t), t).otherwise(F.lit(""))), 3)
    flagged = F.filter(located, lambda x: x["size"] > 0)
    added = F.filter(_plain(flagged), lambda a: ~F.exists(F.col(base), lambda b: (b["start"] < a["end"]) & (a["start"] < b["end"])))
    rows = rows.withColumn(every, F.when(F.size(odd) > 0, F.array_sort(F.concat(F.col(base), added))).otherwise(F.col(base)))
    return rows.drop(tokens, odd), base, every


def described(spans: Column) -> Column:
    """kind:start:end of each span, comma-joined."""
    names = F.array(*map(F.lit, KINDS))
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", F.element_at(names, s["rank"] + 1), s["start"].cast("string"), s["end"].cast("string"))), ",")


def redacted(text: Column, spans: Column, mark: str = "[SECRET]") -> Column:
    """The text with every span, overlapping ones as one, replaced by a mark."""
    kind = "struct<at:int,out:array<string>>"

    def step(acc, s):
        gap = F.when(s["start"] >= acc["at"], F.array(F.substring(text, acc["at"] + 1, s["start"] - acc["at"]), F.lit(mark))).otherwise(F.array().cast("array<string>"))
        return F.struct(F.greatest(acc["at"], s["end"]).alias("at"), F.concat(acc["out"], gap).alias("out")).cast(kind)

    got = F.aggregate(spans, F.struct(F.lit(0).alias("at"), F.array().alias("out")).cast(kind), step, lambda a: F.concat(F.array_join(a["out"], ""), F.substring(text, a["at"] + 1, F.lit(2**31 - 1))))
    return F.when(F.size(spans) > 0, got).otherwise(text)


def fitted(spark: SparkSession, documents: DataFrame, text: str = "text") -> list[float]:
    return train(labelled_sample(documents, text))
