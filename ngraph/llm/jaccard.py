"""N-gram Jaccard join: rare-first prefix filtering with length, positional and suffix filters.

A document's set holds its distinct runs of n words. Two documents link when their sets' Jaccard similarity reaches a
threshold. One map pass counts, over all documents, how many sets hold each shingle, in a table of hashed counters that
grows with the input up to 2 ** MOST_BITS (a byte each when broadcast); shingles are ordered by that count less the
mean load of a counter, rare ones first. Sets that
link share a shingle among the first few of both, so only those prefixes are sent, packed by hash bucket, with one
document for each distinct set of a slice. In each bucket every group of documents with a common prefix shingle is
compared with its smallest id only; pairs pass the length and positional filters, are made distinct, and are
verified once on the whole sets, after a filter on how the sets spread over ranges of hash values (the suffixes'
bound). Groups that do not end up in one component are then compared across components. So copies cost work in
proportion to their number, and no link between different components is missed. A shingle that over HOT sets hold is
dealt over several buckets by document, each with the smallest id of every slice.

Defined results: null and wordless texts have an empty set and link with nothing; fewer words than n make one
shingle; a null id counts as the smallest; an empty table gives no rows. Where ids repeat, a row's node is a 64-bit
hash of its id and text in place of the id, so that only rows equal in both are one node; a component is named by its
smallest id, or by its first node where that id is the smallest of several components.
"""

from __future__ import annotations

import zlib

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from ngraph.llm.common import fresh, lean, materialise, maybe_broadcast, parallelism, slices
from ngraph.llm.textkernel import Texts, Words, mix
from ngraph.operators.components import components

#: Hashed counters of the shingle counts: at least and most 2 ** bits, one for every BYTES_A_SLOT bytes of the table's files
#: between. The bounds limit what is broadcast, not what is found: any order of the shingles gives the same links.
LEAST_BITS, MOST_BITS, BYTES_A_SLOT = 20, 24, 64
#: Blocks that counters are summed in.
BLOCKS = 64
#: Sets with a common shingle from which they are dealt over several buckets.
HOT = 200_000
#: Members of one verification task's group.
MEMBERS = 1024
#: Strays of one group that meet the rest of it in one task.
LOT = 4096
#: Rows (one or two longs) up to which ids are broadcast.
BROADCAST_IDS = 2_000_000
_NO_ID = -(2**63)
_U = np.uint64


def id_of(key: str) -> Column:
    return F.coalesce(F.col(key).cast("long"), F.lit(_NO_ID))


def node_of(key: str, text: str) -> Column:
    """Identity of a row where ids repeat."""
    return F.xxhash64(id_of(key), F.col(text))


def repeat_ids(documents: DataFrame, key: str) -> bool:
    """Whether two rows share an id, null included."""
    return bool(documents.groupBy(id_of(key).alias("ident")).count().where("count > 1").take(1))


def keyed(documents: DataFrame, key: str, text: str, hashed: bool = False) -> DataFrame:
    """doc_key (the node), ident (the id), text."""
    node = node_of(key, text) if hashed else id_of(key)
    return lean(documents).select(node.alias("doc_key"), id_of(key).alias("ident"), F.col(text).alias("text"))


def shingle_sets(words: Words, n: int) -> tuple[np.ndarray, np.ndarray]:
    """(text, hash) of every distinct shingle, by text and then hash."""
    at, hashes = words.windows(n)
    short = np.flatnonzero((words.count > 0) & (words.count < n))
    doc = words.doc[at]
    if len(short):
        hashes = np.concatenate([hashes, words.whole(short)])
        doc = np.concatenate([doc, short])
    order = np.lexsort((hashes, doc))
    doc, hashes = doc[order], hashes[order]
    new = np.ones(len(doc), bool)
    new[1:] = (doc[1:] != doc[:-1]) | (hashes[1:] != hashes[:-1])
    return doc[new], hashes[new]


def _signatures(texts: int, doc: np.ndarray, hashes: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Size of each text's set and two sums over it that identify the set."""
    size = np.bincount(doc, minlength=texts)
    out = [size]
    for values in (hashes, mix(hashes ^ _U(0x5851F42D4C957F2D))):
        sums = np.concatenate([np.zeros(1, np.uint64), np.cumsum(values, dtype=np.uint64)])
        ends = np.cumsum(size)
        out.append((sums[ends] - sums[ends - size]).view(np.int64))
    return tuple(out)


def _slot(hashes: np.ndarray, slots: int) -> np.ndarray:
    return (hashes >> _U(64 - (slots.bit_length() - 1))).astype(np.int64)


def slots_for(documents: DataFrame) -> int:
    """Counters for a table, by the optimizer's estimate of its size."""
    size = int(str(documents._jdf.queryExecution().optimizedPlan().stats().sizeInBytes()))
    return 1 << min(MOST_BITS, max(LEAST_BITS, (size // BYTES_A_SLOT).bit_length()))


FACTS = "doc_key long, ident long, n long, sig_a long, sig_b long, block int, counts binary"


def facts(rows: DataFrame, n: int, slots: int) -> DataFrame:
    """A row per document with its set's size and signature (block null), and the partial shingle counts (block set)."""

    def run(batches):
        total = np.zeros(slots, np.uint32)
        for piece in slices(batches, "text"):
            words = Words(Texts(piece.column("text")), fold=True)
            doc, hashes = shingle_sets(words, n)
            held, times = np.unique(_slot(hashes, slots), return_counts=True)
            total[held] += times.astype(np.uint32)
            size, a, b = _signatures(piece.num_rows, doc, hashes)
            m = piece.num_rows
            yield pa.RecordBatch.from_arrays([piece.column("doc_key"), piece.column("ident"), pa.array(size), pa.array(a), pa.array(b), pa.nulls(m, pa.int32()), pa.nulls(m, pa.binary())], ["doc_key", "ident", "n", "sig_a", "sig_b", "block", "counts"])
        for k, part in enumerate(np.split(total, BLOCKS)):
            if part.any():
                nulls = [pa.nulls(1, pa.int64())] * 5
                yield pa.RecordBatch.from_arrays([*nulls, pa.array([k], pa.int32()), pa.array([zlib.compress(part.tobytes(), 1)], pa.binary())], ["doc_key", "ident", "n", "sig_a", "sig_b", "block", "counts"])

    return materialise(rows.mapInArrow(run, FACTS), "shingle-facts")


def _code(count: np.ndarray) -> np.ndarray:
    """A count as a byte, on a logarithmic scale of 4 % steps."""
    return np.minimum(np.round(8 * np.log2(1.0 + count)), 255).astype(np.uint8)


def _count(code: np.ndarray) -> np.ndarray:
    return np.floor(2.0 ** (code / 8.0) - 1.0 + 1e-9).astype(np.int64)


def shingle_counts(table: DataFrame, slots: int) -> np.ndarray:
    """The summed counters less their mean, a byte each."""
    width = slots // BLOCKS

    def add(part: pa.Table) -> pa.Table:
        total = np.zeros(width, np.uint64)
        for x in part.column("counts").to_pylist():
            total += np.frombuffer(zlib.decompress(x), np.uint32)
        return pa.table({"block": part.column("block").slice(0, 1), "load": [int(total.sum())], "counts": pa.array([total.tobytes()], pa.binary())})

    def shrink(part: pa.Table) -> pa.Table:
        total = np.frombuffer(part.column("counts")[0].as_py(), np.uint64)
        return pa.table({"block": part.column("block"), "codes": [_code(np.maximum(total.astype(float) - part.column("mean")[0].as_py(), 0)).tobytes()]})

    sums = materialise(table.where("block IS NOT NULL").select("block", "counts").groupBy("block").applyInArrow(add, "block int, load long, counts binary"), "shingle-counts")
    mean = (sums.agg(F.sum("load")).first()[0] or 0) // slots
    out = np.zeros(slots, np.uint8)
    for r in sums.withColumn("mean", F.lit(mean).cast("long")).groupBy("block").applyInArrow(shrink, "block int, codes binary").collect():
        out[r["block"] * width : (r["block"] + 1) * width] = np.frombuffer(r["codes"], np.uint8)
    return out


PACKED = "bucket int, keys binary, sizes binary, sigs binary, docs binary, marks binary, places binary, split binary"


def _prefixes(piece: pa.RecordBatch, counts: np.ndarray, n: int, percent: int, buckets: int, hot: int) -> pa.RecordBatch | None:
    """Prefix shingles of the slice's distinct sets, packed by bucket."""
    words = Words(Texts(piece.column("text")), fold=True)
    doc, hashes = shingle_sets(words, n)
    if not len(doc):
        return None
    keys = piece.column("doc_key").to_numpy(zero_copy_only=False).astype(np.int64)
    size, sig, _ = _signatures(piece.num_rows, doc, hashes)
    by_key = np.argsort(keys, kind="stable")
    _, first = np.unique(sig[by_key], return_index=True)
    chosen = np.zeros(piece.num_rows, bool)
    chosen[by_key[first]] = True  # the smallest id of each distinct set
    mine = chosen[doc]
    doc, hashes = doc[mine], hashes[mine]
    held = counts[_slot(hashes, len(counts))]
    order = np.lexsort(((held.astype(np.uint64) << _U(56)) | (hashes >> _U(8)), doc))
    doc, hashes, held = doc[order], hashes[order], held[order]
    m = np.bincount(doc, minlength=piece.num_rows)
    place = np.arange(len(doc)) - np.repeat(np.cumsum(m) - m, m)
    prefix = m - (percent * m + 99) // 100 + 1
    inside = place < prefix[doc]
    doc, hashes, held, place = doc[inside], hashes[inside], _count(held[inside]), place[inside]
    parts = np.maximum(held // hot + (held > hot), 1)
    split = np.unique(hashes[parts > 1])
    salt = (mix(keys[doc].view(np.uint64)) % parts.astype(np.uint64)).astype(np.int64)
    if (parts > 1).any():  # of a hot shingle, the slice's smallest id goes to every part
        many = np.flatnonzero(parts > 1)
        many = many[np.lexsort((keys[doc[many]], hashes[many]))]
        lead = many[np.append(True, hashes[many][1:] != hashes[many][:-1])]
        extra = np.repeat(lead, parts[lead])
        turn = np.arange(len(extra)) - np.repeat(np.cumsum(parts[lead]) - parts[lead], parts[lead])
        rest = np.setdiff1d(np.arange(len(doc)), lead)
        pick, salt = np.concatenate([rest, extra]), np.concatenate([salt[rest], turn])
        doc, hashes, place = doc[pick], hashes[pick], place[pick]
    rank = (mix(hashes + salt.astype(np.uint64) * _U(0x9E3779B97F4A7C15)) % _U(buckets)).astype(np.int64)
    order = np.argsort(rank, kind="stable")
    bounds = np.searchsorted(rank[order], np.arange(buckets + 1))
    doc, marks, place = doc[order], hashes[order], place[order].astype(np.uint32)
    rows = []
    for k in range(buckets):
        i, j = int(bounds[k]), int(bounds[k + 1])
        if j > i:
            used, local = np.unique(doc[i:j], return_inverse=True)
            rows.append((k, keys[used].tobytes(), size[used].astype(np.uint32).tobytes(), sig[used].tobytes(), local.astype(np.uint32).tobytes(), marks[i:j].tobytes(), place[i:j].tobytes(), np.intersect1d(split, marks[i:j]).tobytes()))
    kinds = [pa.int32(), *[pa.binary()] * 7]
    return pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(zip(*rows, strict=True), kinds, strict=True)], ["bucket", "keys", "sizes", "sigs", "docs", "marks", "places", "split"])


STARS = "lead long, member long, likely boolean, groups array<long>, lead_n long, member_n long, lead_places array<int>, member_places array<int>"


def least_overlap(a: np.ndarray, b: np.ndarray, percent: int) -> np.ndarray:
    """Least intersection with which sets of sizes a and b link."""
    return (percent * (a + b) + 99 + percent) // (100 + percent)


def _may_link(na: np.ndarray, nb: np.ndarray, at_a: np.ndarray, at_b: np.ndarray, percent: int) -> np.ndarray:
    """Length and positional filters of two sets whose first common shingle stands at these places."""
    return (100 * np.minimum(na, nb) >= percent * np.maximum(na, nb)) & (np.minimum(na - at_a, nb - at_b) >= least_overlap(na, nb, percent))


def most_partner(n, place, percent: int):
    """Largest size of a set that can link with one of size n whose first common shingle stands at `place`."""
    return np.minimum((100 + percent) * (n - place) // percent - n, 100 * n // percent)


def _has_partner(marks: np.ndarray, n: np.ndarray, place: np.ndarray, percent: int) -> np.ndarray:
    """Which entries (sorted by mark) may pass the filters with another of their group.

    Two entries pass if each one's size is within the other's bound (`most_partner`); so an entry has a partner if, among
    the other entries no larger than its bound, the highest bound reaches its own size."""
    most = most_partner(n, place, percent)
    order = np.lexsort((n, marks))
    m, size, top = marks[order], n[order], most[order]
    first = np.flatnonzero(np.append(True, m[1:] != m[:-1])) if len(m) else np.zeros(0, np.int64)
    group = np.repeat(np.arange(len(first)), np.diff(np.append(first, len(m))))
    # running best and second best bound within the group, as one number each, rising from group to group
    step = np.int64(1) << 33
    best = np.maximum.accumulate(top + group * step)
    leader = np.maximum.accumulate(np.where(best == top + group * step, np.arange(len(m)), 0))
    second = np.where(leader == np.arange(len(m)), np.append(-step, best[:-1]), top + group * step)
    second = np.maximum.accumulate(np.maximum(second, group * step - step // 2))
    upto = np.searchsorted(size + group * step, top + group * step, "right") - 1  # the last entry within the bound
    upto = np.maximum(upto, first[group] if len(first) else 0)
    others = np.where(leader[upto] == np.arange(len(m)), second[upto], best[upto]) - group * step
    out = np.zeros(len(m), bool)
    out[order] = (others >= size) & (top >= size[first[group]] if len(m) else False)
    return out


def _stars(table: pa.Table, percent: int) -> pa.Table:
    """Every group's members against its smallest id, one row for each such pair of the bucket."""
    get = lambda name, kind: [np.frombuffer(x, kind) for x in table.column(name).to_pylist()]
    keys = get("keys", np.int64)
    base = np.concatenate([[0], np.cumsum([len(k) for k in keys])])
    doc = np.concatenate([d + b for d, b in zip(get("docs", np.uint32), base[:-1], strict=True)]).astype(np.int64)
    keys, sizes, sigs = np.concatenate(keys), np.concatenate(get("sizes", np.uint32)).astype(np.int64), np.concatenate(get("sigs", np.int64))
    marks, place = np.concatenate(get("marks", np.uint64)), np.concatenate(get("places", np.uint32)).astype(np.int64)
    split = np.unique(np.concatenate(get("split", np.uint64)))
    # one entry for each distinct set of a group: that of the smallest id
    order = np.lexsort((keys[doc], sigs[doc], marks))
    marks, doc, place = marks[order], doc[order], place[order]
    new = np.ones(len(doc), bool)
    new[1:] = (marks[1:] != marks[:-1]) | (sigs[doc][1:] != sigs[doc][:-1])
    marks, doc, place = marks[new], doc[new], place[new]
    possible = _has_partner(marks, sizes[doc], place, percent)
    if split.any():  # other entries of a split group may stand in other buckets
        possible |= np.isin(marks, split)
    marks, doc, place = marks[possible], doc[possible], place[possible]
    order = np.lexsort((keys[doc], marks))
    marks, doc, place = marks[order], doc[order], place[order]
    first = np.flatnonzero(np.append(True, marks[1:] != marks[:-1])) if len(marks) else np.zeros(0, np.int64)
    size = np.diff(np.append(first, len(marks)))
    lead = np.repeat(first, size)
    other = np.flatnonzero(lead != np.arange(len(marks)))
    lead, member = lead[other], other
    a, b, pa_, pb = keys[doc[lead]], keys[doc[member]], place[lead], place[member]
    na, nb = sizes[doc[lead]], sizes[doc[member]]
    likely = _may_link(na, nb, pa_, pb, percent)
    group = marks[member].view(np.int64)
    order = np.lexsort((group, b, a))
    a, b, likely, group, na, nb, pa_, pb = (x[order] for x in (a, b, likely, group, na, nb, pa_, pb))
    head = np.flatnonzero(np.append(True, (a[1:] != a[:-1]) | (b[1:] != b[:-1]))) if len(a) else np.zeros(0, np.int64)
    lists = lambda x, kind: pa.ListArray.from_arrays(pa.array(np.append(head, len(a)), pa.int32()), pa.array(x, kind))
    some = np.logical_or.reduceat(likely, head) if len(head) else np.zeros(0, bool)
    return pa.Table.from_arrays([pa.array(a[head]), pa.array(b[head]), pa.array(some), lists(group, pa.int64()), pa.array(na[head]), pa.array(nb[head]), lists(pa_, pa.int32()), lists(pb, pa.int32())], ["lead", "member", "likely", "groups", "lead_n", "member_n", "lead_places", "member_places"])


def _verify(table: pa.Table, n: int, percent: int) -> pa.Table:
    """Of a group (lead, its members' texts, and its own as the member equal to it), the members that link with the lead."""
    members = table.column("member").to_numpy()
    lead = table.column("lead")[0].as_py()
    texts = table.column("text").combine_chunks()
    texts = texts.combine_chunks() if isinstance(texts, pa.ChunkedArray) else texts
    doc, hashes = shingle_sets(Words(Texts(texts), fold=True), n)
    size = np.bincount(doc, minlength=len(members))
    own_at = np.flatnonzero(members == lead)
    if not len(own_at):
        return pa.table({"a": pa.array([], pa.int64()), "b": pa.array([], pa.int64())})
    own_at = own_at[0]
    own = hashes[doc == own_at]
    need = least_overlap(size, len(own), percent)
    # what the sets could share at most, by ranges of hash values
    spread = np.zeros((len(members), 16), np.int64)
    np.add.at(spread, (doc, (hashes >> _U(60)).astype(np.int64)), 1)
    bound = np.minimum(spread, spread[own_at]).sum(1)
    alive = (bound >= need) & (members != lead) & (size > 0)
    mine = alive[doc]
    place = np.minimum(np.searchsorted(own, hashes[mine]), len(own) - 1)
    shared = np.bincount(doc[mine], weights=own[place] == hashes[mine], minlength=len(members)).astype(np.int64)
    good = alive & (100 * shared >= percent * (size + len(own) - shared))
    return pa.table({"a": pa.array(np.full(int(good.sum()), lead, np.int64)), "b": pa.array(members[good])})


def verified(pairs: DataFrame, rows: DataFrame, n: int, percent: int, hashed: bool = False) -> DataFrame:
    """The pairs (lead, member) that link, each checked once on whole sets; a lead's members are dealt in lots of MEMBERS."""
    pairs = materialise(pairs.select("lead", "member").distinct(), "candidate-pairs")
    many = pairs.groupBy("lead").agg(F.ceil(F.count("*") / MEMBERS).alias("lots"))
    dealt = pairs.join(many, "lead").withColumn("lot", F.pmod(F.xxhash64("member"), F.col("lots")))
    with_lead = dealt.select("lead", "lot", "member").unionByName(dealt.select("lead", "lot", F.col("lead").alias("member")).distinct())
    ids = pairs.select(F.col("lead").alias("doc_key")).unionByName(pairs.select(F.col("member").alias("doc_key"))).distinct()
    ids = materialise(ids, "candidate-ids")
    texts = rows.join(maybe_broadcast(ids, ids.count(), BROADCAST_IDS), "doc_key", "left_semi").select("doc_key", "text")
    texts = texts.dropDuplicates(["doc_key"]) if hashed else texts  # rows of one node have one text
    groups = with_lead.join(texts.withColumnRenamed("doc_key", "member"), "member")
    return materialise(groups.groupBy("lead", "lot").applyInArrow(lambda t: _verify(t, n, percent), "a long, b long"), "links")


def cross_pairs(entries: DataFrame, percent: int) -> DataFrame:
    """Pairs (lead, member) of a stray and an entry of another label in its group that pass the length and positional filters.

    entries: group, node, label, n, place, stray. A group's profile, the highest bound of each set size, first drops the
    entries that no other can pass with, so a pair of groups' members is formed only where the filters leave it; strays
    of a group are dealt in lots of LOT, each of which meets the group's entries in a task of its own."""
    most = F.least(F.floor((100 + percent) * (F.col("n") - F.col("place")) / percent) - F.col("n"), F.floor(100 * F.col("n") / percent))
    entries = entries.withColumn("most", most.cast("long"))
    with_stray = materialise(entries.where("stray").groupBy("group").agg(F.count("*").alias("strays")), "stray-groups")
    n_groups = with_stray.count()
    small = lambda df: maybe_broadcast(df, n_groups, BROADCAST_IDS // 16)
    entries = entries.join(small(with_stray), "group")
    by_size = entries.groupBy("group", "n").agg(F.max("most").alias("most"), F.count("*").alias("copies"))
    profile = by_size.groupBy("group").agg(F.collect_list(F.struct("n", "most", "copies")).alias("profile"))
    fits = lambda c: (c["n"] <= F.col("most")) & (c["most"] >= F.col("n")) & ((c["n"] != F.col("n")) | (c["copies"] > 1))
    alive = materialise(entries.join(small(profile), "group").where(F.exists("profile", fits)).drop("profile"), "open-entries")
    lots = F.ceil(F.col("strays") / LOT)
    strays = alive.where("stray").select("group", F.pmod(F.xxhash64("node"), lots).alias("lot"), *(F.col(c).alias(f"stray_{c}") for c in ("node", "label", "n", "most")))
    others = alive.select("group", F.explode(F.sequence(F.lit(0).cast("long"), lots.cast("long") - 1)).alias("lot"), "node", "label", "n", "most")
    pairs = strays.join(others, ["group", "lot"]).where("stray_label <> label AND n <= stray_most AND stray_n <= most")
    return pairs.select(F.least("stray_node", "node").alias("lead"), F.greatest("stray_node", "node").alias("member")).distinct()


def joined(documents: DataFrame, *, key: str = "doc_id", text: str = "text", n: int = 5, percent: int = 80, hot: int = HOT, hashed: bool | None = None) -> tuple[DataFrame, DataFrame]:
    """(classes, links): a row per document (doc_key, n_shingles, component, node, first), and the links between nodes of distinct sets.

    doc_key is the row's id, node its node, and first the node with the smallest id of its component. `hashed` says whether ids repeat, where known."""
    spark = documents.sparkSession
    hashed = repeat_ids(documents, key) if hashed is None else hashed
    rows = keyed(documents, key, text, hashed)
    slots = slots_for(documents)
    table = facts(rows, n, slots)
    counts = spark.sparkContext.broadcast(shingle_counts(table, slots))  # 2 ** MOST_BITS bytes at most
    buckets = parallelism(spark)

    def prefixes(batches):
        for piece in slices(batches, "text"):
            if (out := _prefixes(piece, counts.value, n, percent, buckets, hot)) is not None:
                yield out

    stars = materialise(rows.mapInArrow(prefixes, PACKED).groupBy("bucket").applyInArrow(lambda t: _stars(t, percent), STARS), "prefix-stars")
    links = verified(stars.where("likely"), rows, n, percent, hashed)
    labels = materialise(components(links, "a", "b"), "star-components")
    # groups whose members are not all in their smallest id's component: strays against members of other components
    of = lambda name: labels.select(F.col("node").alias(name), F.col("component").alias(f"{name}_label"))
    tagged = stars.join(of("lead"), "lead", "left").join(of("member"), "member", "left")
    tagged = tagged.withColumns({"lead_label": F.coalesce("lead_label", "lead"), "member_label": F.coalesce("member_label", "member")})
    each = tagged.select("member", "member_label", "member_n", F.col("lead_label") != F.col("member_label"), F.explode(F.arrays_zip("groups", "member_places"))).toDF("node", "label", "n", "stray", "g")
    across = cross_pairs(materialise(each.select("g.groups", "node", "label", "n", "g.member_places", "stray").toDF("group", "node", "label", "n", "place", "stray"), "group-entries"), percent)
    across = across.join(stars.where("likely").select(F.least("lead", "member").alias("lead"), F.greatest("lead", "member").alias("member")), ["lead", "member"], "left_anti")
    across = materialise(across, "cross-pairs")
    if across.take(1):
        links = links.unionByName(verified(across, rows, n, percent, hashed))
        labels = materialise(components(links, "a", "b"), "components")
    each = table.where("block IS NULL")
    sets = each.where("n > 0").groupBy("n", "sig_a", "sig_b").agg(F.min("doc_key").alias("node"), F.count("*").alias("copies"), F.min(F.struct("ident", "doc_key")).alias("lead"))
    shared = materialise(sets.join(labels, "node", "left").where("copies > 1 OR component IS NOT NULL").select("n", "sig_a", "sig_b", F.coalesce("component", "node").alias("component"), "lead"), "set-components")
    if not hashed:  # nodes are ids: a component's label is its smallest id
        classes = each.join(maybe_broadcast(shared.drop("lead"), shared.count(), BROADCAST_IDS // 4), ["n", "sig_a", "sig_b"], "left")
        label = F.coalesce("component", "doc_key")
        return classes.select("doc_key", F.col("n").alias("n_shingles"), label.alias("component"), F.col("doc_key").alias("node"), label.alias("first")), links
    leads = materialise(shared.groupBy("component").agg(F.min("lead").alias("lead")), "component-leads")
    shared = shared.drop("lead").join(maybe_broadcast(leads, leads.count(), BROADCAST_IDS // 4), "component").drop("component")
    shared = materialise(shared, "set-leads")
    classes = each.join(maybe_broadcast(shared, shared.count(), BROADCAST_IDS // 4), ["n", "sig_a", "sig_b"], "left").withColumn("lead", F.coalesce("lead", F.struct("ident", "doc_key")))
    classes = materialise(classes.select("ident", "doc_key", "n", F.col("lead.ident").alias("lead_ident"), F.col("lead.doc_key").alias("first")), "node-classes")
    several = classes.groupBy("lead_ident").agg(F.min("first").alias("a"), F.max("first").alias("b")).where("a != b").select("lead_ident", F.lit(True).alias("several"))
    several = materialise(several, "ids-of-several")
    classes = classes.join(maybe_broadcast(several, several.count(), BROADCAST_IDS), "lead_ident", "left")
    label = F.when(F.col("several"), F.col("first")).otherwise(F.col("lead_ident"))
    return classes.select(F.col("ident").alias("doc_key"), F.col("n").alias("n_shingles"), label.alias("component"), F.col("doc_key").alias("node"), "first"), links


def distinct_documents(documents: DataFrame, *, key: str = "doc_id", text: str = "text", **parameters) -> DataFrame:
    """One document of each class, the one with the smallest id, with its own columns; rows without a word all stay."""
    hashed = repeat_ids(documents, key)
    classes, _ = joined(documents, key=key, text=text, hashed=hashed, **parameters)
    classes = materialise(classes, "near-duplicate-classes")
    later = materialise(classes.where("first != node").select("node").distinct(), "later-copies")
    (name,) = fresh(documents, "row_node")
    rows = documents.withColumn(name, node_of(key, text) if hashed else id_of(key))
    within = lambda nodes, how: rows.join(maybe_broadcast(nodes.withColumnRenamed("node", name), nodes.count(), BROADCAST_IDS), name, how)
    if not hashed:
        return within(later, "left_anti").select(*documents.columns)
    repeated = classes.where("first = node AND n_shingles > 0").groupBy("node").count().where("count > 1").select("node")
    repeated = materialise(repeated, "repeated-rows")
    once = within(repeated, "left_semi").dropDuplicates([name])
    return within(materialise(later.unionByName(repeated), "later-or-repeated"), "left_anti").unionByName(once).select(*documents.columns)
