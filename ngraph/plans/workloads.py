"""The experiment workloads: each sweeps one parameter and reports accuracy and cost, a row per setting.

Sizes follow the tables they are given; results are one-row measures, so only those come to the driver. Defaults are a few
settings of one data set; the parameters take the whole ranges and any of DATASETS."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ngraph.functions import similarity as S
from ngraph.operators import cost, exact, insert, partition, quality, search
from ngraph.operators import remove as removal
from ngraph.operators.graph import Graph, from_edges
from ngraph.operators.search import VARIANTS, SearchParams
from ngraph.runtime import materialise
from ngraph.sources import points as P

K = 10
#: name -> point set, similarity, expansion that suits it
DATASETS: dict[str, tuple[Callable, Callable[[], S.Sim], float]] = {
    "gm3": (P.gm3, lambda: S.euclidean(3), 4.5),
    "part3": (P.part3, lambda: S.euclidean(3), 4.5),
    "gm20": (P.gm20, S.euclidean, 4.5),
    "emb20": (P.emb20, S.euclidean, 1.1),
    "emb64": (P.emb64, S.euclidean, 1.1),
    "label": (P.label, S.jaro_winkler, 1.1),
    "page": (P.page, S.jaro_winkler, 1.1),
    "page_edits": (P.page, S.levenshtein, 1.1),
}


class Setting:
    """A point set cut into a base graph, arrivals, and the truth about both."""

    def __init__(self, spark: SparkSession, sf_dir: str, dataset: str, k: int = K):
        maker, sim, self.expansion = DATASETS[dataset]
        self.spark, self.dataset, self.k, self.sim = spark, dataset, k, sim()
        self.points = materialise(maker(spark, sf_dir).select("node_id", "point"), "points")
        self.base, self.new = P.base(self.points), P.added(self.points)
        self.n, self.na = self.base.count(), self.new.count()
        self.graph = from_edges(self.base, exact.build_blocked(self.base, k, self.sim), k, self.sim)
        self._truth = None

    @property
    def truth(self) -> DataFrame:
        if self._truth is None:
            self._truth = materialise(exact.build_blocked(self.points, self.k, self.sim), "truth")
        return self._truth

    def scores(self, grown: Graph, n: int | None = None, na: int | None = None, truth: DataFrame | None = None) -> tuple[int, float, float]:
        """Correct edges, Q and recall."""
        n, na = n or self.n, na or self.na
        e_c = quality.correct_edges(grown.edges, truth if truth is not None else self.truth).first()[0]
        return e_c, round(quality.q_add(n, na, self.k, e_c), 6), round(quality.recall(n, na, self.k, e_c), 6)


def totals(costs: DataFrame) -> dict[str, int]:
    return costs.agg(*(F.sum(c).alias(c) for c in costs.columns if c not in ("batch",))).first().asDict()


def quality_growth(spark: SparkSession, sf_dir: str, datasets=("gm3",), steps: int = 4) -> DataFrame:
    """Accuracy after each of several rounds of additions, against the exact graph of everything so far."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        graph = partition.partitioned(s.graph, 4, "sampled")
        cuts = [r[0] for r in s.new.select(F.percentile("node_id", F.array(*(F.lit((i + 1) / steps) for i in range(steps)))).alias("q")).select(F.explode("q")).collect()]
        before, since = s.n, -(2**62)
        for i, cut in enumerate(cuts):
            batch = s.new.where((F.col("node_id") > since) & (F.col("node_id") <= cut))
            since = cut
            graph, _ = insert.add(graph, batch, SearchParams(expansion=s.expansion))
            na = graph.nodes.count() - s.n
            truth = exact.build_blocked(graph.points, s.k, s.sim)
            rows.append((name, i + 1, before, na, *s.scores(graph, s.n, na, truth)))
    return spark.createDataFrame(rows, "dataset string, step int, n long, na long, ec long, q double, recall double")


def parallelism(spark: SparkSession, sf_dir: str, datasets=("gm3",), parts=(1, 2, 4, 8, 16)) -> DataFrame:
    """The same additions on more and more partitions: accuracy, time, climbs stuck at a cut edge."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        for p in parts:
            graph = partition.partitioned(s.graph, p, "sampled")
            (grown, costs), seconds = cost.timed(lambda g=graph, s=s: insert.add(g, s.new, SearchParams(expansion=s.expansion)))
            t = totals(costs)
            rows.append((name, p, s.scores(grown)[1], round(seconds, 3), round(s.na / seconds, 3), t["search_sims"], t["restarts"], t["boundary_restarts"]))
    return spark.createDataFrame(rows, "dataset string, p int, q double, seconds double, nodes_per_second double, search_sims long, restarts long, boundary_restarts long")


def depth(spark: SparkSession, sf_dir: str, datasets=("gm3",), depths=(0, 1, 2, 3, 4)) -> DataFrame:
    """How far the update walks: accuracy and evaluations of search and update."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        graph = partition.partitioned(s.graph, 4, "sampled")
        for depth_ in depths:
            grown, costs = insert.add(graph, s.new, SearchParams(expansion=s.expansion), max_depth=depth_)
            t = totals(costs)
            rows.append((name, depth_, s.scores(grown)[1], t["search_sims"], t["update_sims"], cost.update_bound(K, depth_)[0] * s.na))
    return spark.createDataFrame(rows, "dataset string, depth int, q double, search_sims long, update_sims long, bound long")


def search_speedup(spark: SparkSession, sf_dir: str, datasets=("gm3",), speedups=(1.0, 2.0, 4.0, 8.0, 16.0, 32.0)) -> DataFrame:
    """Smaller and smaller search budgets."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        graph = partition.partitioned(s.graph, 4, "sampled")
        for speedup in speedups:
            grown, costs = insert.add(graph, s.new, SearchParams(speedup=speedup, expansion=s.expansion))
            t = totals(costs)
            rows.append((name, speedup, s.scores(grown)[1], t["search_sims"], t["update_sims"]))
    return spark.createDataFrame(rows, "dataset string, speedup double, q double, search_sims long, update_sims long")


def expansion(spark: SparkSession, sf_dir: str, datasets=("gm3", "label"), values=(1.01, 1.1, 1.5, 2.0, 4.5, None)) -> DataFrame:
    """How bad a start must be to be dropped; no value means that none is."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        graph = partition.partitioned(s.graph, 4, "sampled")
        for e in values:
            grown, costs = insert.add(graph, s.new, SearchParams(speedup=8.0, expansion=e))
            t = totals(costs)
            rows.append((name, e, s.scores(grown)[1], t["search_sims"], t["rejected_starts"]))
    return spark.createDataFrame(rows, "dataset string, e double, q double, sims long, rejected_starts long")


def dimension(spark: SparkSession, sf_dir: str, datasets=("gm20", "emb20"), ks=(5, 10, 20)) -> DataFrame:
    """Neighbours per node in high dimension."""
    rows = []
    for name in datasets:
        for k in ks:
            s = Setting(spark, sf_dir, name, k)
            grown, _ = insert.add(partition.partitioned(s.graph, 4, "sampled"), s.new, SearchParams(expansion=s.expansion), max_depth=2)
            rows.append((name, k, s.scores(grown)[1]))
    return spark.createDataFrame(rows, "dataset string, k int, q double")


def partitioning(spark: SparkSession, sf_dir: str, datasets=("gm3",), p: int = 4, sweeps=(1, 3)) -> DataFrame:
    """No partitioning, random placement, full sweeps and the sampled form."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        for method, options in [("none", {}), ("random", {}), *(("full", {"iters": i}) for i in sweeps), ("sampled", {})]:
            graph = partition.partitioned(s.graph, p, method, **options)
            parts = materialise(graph.nodes.select("node_id", "part"), "parts")
            cut = quality.edge_cut(graph.edges, parts).first()["share"]
            balance = quality.balance(parts, 1 if method == "none" else p).first()["balance"]
            grown, _ = insert.add(graph, s.new, SearchParams(speedup=8.0, expansion=s.expansion))
            rows.append((name, method + (f"-{options['iters']}" if options else ""), s.scores(grown)[1], cut, balance))
    return spark.createDataFrame(rows, "dataset string, method string, q double, edge_cut double, balance double")


def scalability(spark: SparkSession, sf_dir: str, parts=(1, 2, 4), per_part: int | None = None, adds: int = 100, truths: int = 200) -> DataFrame:
    """Nodes per partition fixed, partitions growing; accuracy on the exact lists of a few nodes."""
    points = materialise(P.ord3(spark, sf_dir), "points")
    per_part = per_part or max(100, points.count() // (2 * max(parts) + 1))
    sim, rows = S.euclidean(3), []
    for p in parts:
        n = per_part * p
        base, new = points.where(F.col("node_id") < n), points.where((F.col("node_id") >= n) & (F.col("node_id") < n + adds))
        graph = from_edges(base, exact.build_blocked(base, K, sim), K, sim)
        graph = partition.partitioned(graph, p, "sampled")
        (grown, _), seconds = cost.timed(lambda g=graph, new=new: insert.add(g, new, SearchParams(expansion=4.5)))
        known = exact.sample(grown.points, truths, K, sim).select(F.col("query_id").alias("src"), F.col("id").alias("dst"), "sim")
        known = materialise(known, "truths")
        right = grown.edges.join(known, ["src", "dst"], "left_semi").count() / known.count()
        na = new.count()
        rows.append((p, n, round(quality.q_add(n, na, K, round(right * K * (n + na))), 6), round(right, 6), round(seconds, 3), round(na / seconds, 3)))
    return spark.createDataFrame(rows, "p int, n long, q double, recall double, seconds double, nodes_per_second double")


def removals(spark: SparkSession, sf_dir: str, datasets=("gm3",), shares=(0.005, 0.02, 0.05), depths=(0, 1, 2, 3)) -> DataFrame:
    """Accuracy and evaluations of removals, against the naive ones."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        whole = from_edges(s.points, s.truth, s.k, s.sim)
        n = s.n + s.na
        for share in shares:
            ids = materialise(P.removed(s.points, share), "ids")
            nr = ids.count()
            if not nr:
                continue
            rest = s.points.join(ids, "node_id", "left_anti")
            truth = materialise(exact.build_blocked(rest, s.k, s.sim), "truth")
            for depth_ in depths:
                left, costs = removal.remove(whole, ids, depth_)
                e_c = quality.correct_edges(left.edges, truth).first()[0]
                sims, naive = costs.first()["sims"], cost.naive_remove(n, nr, s.k)
                rows.append((name, nr, depth_, round(quality.q_remove(n, nr, s.k, e_c), 6), sims, naive, round(sims / naive, 6)))
    return spark.createDataFrame(rows, "dataset string, nr long, depth int, q double, sims long, naive long, share double")


def model(spark: SparkSession, sf_dir: str, cases=((4, 2), (10, 2), (10, 3), (10, 4))) -> DataFrame:
    """The closed form of the first-improvement move, and the improving neighbours counted on a graph in R^3."""
    closed = cost.eager_model_rows(spark, list(cases)).withColumn("source", F.lit("model"))
    s = Setting(spark, sf_dir, "gm3")
    seen = cost.eager_empirical(s.graph, s.new.select(F.col("node_id").alias("query_id"), "point")).first()
    es = seen["el"] / (1 + seen["eh"])
    counted = spark.createDataFrame([(K, 3, seen["eh"], seen["el"], round(es, 6), round(es + 1, 6), round(K / es, 6), "counted")], closed.schema)
    return closed.unionByName(counted)


def ablation(spark: SparkSession, sf_dir: str, datasets=("gm3", "label"), speedup: float = 8.0) -> DataFrame:
    """The plain climb, each shortcut alone, and both, under one budget."""
    from dataclasses import replace

    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        graph = partition.partitioned(s.graph, 4, "sampled")
        queries = s.new.select(F.col("node_id").alias("query_id"), "point")
        right = materialise(exact.search(s.base, queries, s.k, s.sim), "truth")
        for variant, params in VARIANTS.items():
            params = replace(params, speedup=speedup, expansion=s.expansion if params.expansion else None)
            found, counted = search.search_with_stats(graph, queries, params)
            hits = found.join(right.select("query_id", "id"), ["query_id", "id"], "left_semi").count()
            t = counted.agg(*(F.sum(c).alias(c) for c in search.STATS)).first()
            rows.append((name, variant, round(hits / right.count(), 6), t["sims"], t["restarts"], t["rejected_starts"]))
    return spark.createDataFrame(rows, "dataset string, variant string, recall double, sims long, restarts long, rejected_starts long")


def text_similarity(spark: SparkSession, sf_dir: str, datasets=("label", "page", "page_edits")) -> DataFrame:
    """Additions under a similarity that is no metric."""
    rows = []
    for name in datasets:
        s = Setting(spark, sf_dir, name)
        grown, costs = insert.add(partition.partitioned(s.graph, 4, "sampled"), s.new, SearchParams(expansion=s.expansion))
        tie = quality.correct_edges(grown.edges, s.truth, "tie_aware").first()[0]
        t = totals(costs)
        rows.append((name, s.sim.name, s.scores(grown)[1], round(quality.q_add(s.n, s.na, s.k, tie), 6), t["search_sims"], t["update_sims"]))
    return spark.createDataFrame(rows, "dataset string, similarity string, q double, q_tie_aware double, search_sims long, update_sims long")


def repeat(work: Callable[[int], DataFrame], keys: list[str], times: int = 3) -> DataFrame:
    """Mean and deviation of every number over several seeds."""
    runs = None
    for seed in range(times):
        one = work(seed)
        runs = one if runs is None else runs.unionByName(one)
    numbers = [c for c, t in runs.dtypes if c not in keys and t in ("double", "bigint", "int")]
    return runs.groupBy(*keys).agg(*(f(c).alias(f"{c}_{tag}") for c in numbers for f, tag in ((F.avg, "mean"), (F.stddev_samp, "deviation"))))


def repeated_search(spark: SparkSession, sf_dir: str, times: int = 3) -> DataFrame:
    """Recall of the search over several seeds."""
    s = Setting(spark, sf_dir, "gm3")
    graph = partition.partitioned(s.graph, 4, "sampled")
    queries = s.new.select(F.col("node_id").alias("query_id"), "point")
    right = materialise(exact.search(s.base, queries, s.k, s.sim), "truth")

    def one(seed: int) -> DataFrame:
        found, counted = search.search_with_stats(graph, queries, SearchParams(speedup=8.0, expansion=s.expansion, seed=seed))
        hits = found.join(right.select("query_id", "id"), ["query_id", "id"], "left_semi").count()
        return spark.createDataFrame([("gm3", hits / right.count(), counted.agg(F.sum("sims")).first()[0])], "dataset string, recall double, sims long")

    return repeat(one, ["dataset"], times)


def quality_growth_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality_growth(spark, sf_dir, ("label",), 2)


def depth_text(spark: SparkSession, sf_dir: str) -> DataFrame:
    return depth(spark, sf_dir, ("label",), (0, 2))


WORKLOADS = {
    "workload_quality_text": quality_growth_text,
    "workload_depth_text": depth_text,
    "workload_quality": quality_growth,
    "workload_parallelism": parallelism,
    "workload_depth": depth,
    "workload_speedup": search_speedup,
    "workload_expansion": expansion,
    "workload_dimension": dimension,
    "workload_partitioning": partitioning,
    "workload_scalability": scalability,
    "workload_removal": removals,
    "workload_model": model,
    "workload_ablation": ablation,
    "workload_text": text_similarity,
    "workload_repeat": repeated_search,
}
