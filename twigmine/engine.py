"""The public face: guides, logs, mining, rewriting, caching and measures on one session."""

from __future__ import annotations

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import guides
from .functions.inclusion import covers_df, includes
from .guides import Guide
from .operators import cache, metrics, mining, rewrite
from .sources import logs


class PatternEngine:
    def __init__(self, spark: SparkSession):
        self.spark = spark

    # guides and logs
    def guide_from_schema(self, edges: DataFrame, root: str, any_children: tuple[str, ...] = ()) -> Guide:
        return guides.unroll(edges, root, any_children)

    def guide_from_log(self, paths: DataFrame) -> Guide:
        return guides.collect_guide(guides.guide_from_paths(paths))

    def log(self, name: str, sf_dir: str) -> tuple[DataFrame, Guide]:
        """A named log of the given tables (`order` or one of sources.logs.PATH_LOGS) and its guide."""
        if name == "order":
            return logs.order_log(self.spark, sf_dir), guides.G11
        return logs.path_log(self.spark, sf_dir, name)

    def rooted(self, paths: DataFrame, roots: str = "synthetic") -> DataFrame | dict[str, DataFrame]:
        """Path logs with several roots: one synthetic root above all, or a log for each root label."""
        if roots == "synthetic":
            return paths.withColumn("path", F.concat(F.array(F.lit("(root)")), "path"))
        if roots == "partition":
            labels = [r[0] for r in paths.select(F.get("path", F.lit(0))).distinct().limit(guides.MAX_NODES + 1).collect()]
            if len(labels) > guides.MAX_NODES:
                raise ValueError(f"over {guides.MAX_NODES} root labels")
            return {x: paths.filter(F.get("path", F.lit(0)) == x) for x in labels}
        raise ValueError(roots)

    # mining
    def mine(self, log: DataFrame, guide: Guide, sigma: float | str, algorithm: str = "covered", **options) -> mining.Run:
        """algorithm: a key of mining.ALGORITHMS; options as its function takes them (semantics, prune, scan, support, max_edges)."""
        return mining.ALGORITHMS[algorithm](log, guide, sigma, **options)

    def incremental(self, dictionary: DataFrame, new_log: DataFrame) -> DataFrame:
        """A dictionary (nodes, weight) with a new part of the log added."""
        new = new_log.groupBy("nodes").agg(F.count("*").alias("weight"))
        return dictionary.select("nodes", "weight").unionByName(new).groupBy("nodes").agg(F.sum("weight").alias("weight"))

    def mine_each(self, log: DataFrame, guide: Guide, sigma: float | str, group: str) -> DataFrame:
        """Frequent patterns of each group (such as a user) on its own: (group, k, nodes, freq)."""
        totals = log.groupBy(group).agg(F.count("*").alias("n"))
        edges = F.broadcast(self.spark.createDataFrame([(i, guide.parent(i)) for i in range(2, guide.size + 1)], "node int, parent int"))
        counted = log.groupBy(group, "nodes").agg(F.count("*").alias("weight"))
        rows = counted.select(group, F.array(F.lit(1)).alias("sub"), "nodes", "weight")
        out, k = None, 1
        while True:
            rows = rows.join(edges, F.expr("node > element_at(sub, -1) AND array_contains(sub, parent) AND array_contains(nodes, node)")).select(group, F.array_append("sub", F.col("node")).alias("sub"), "nodes", "weight")
            freq = rows.groupBy(group, "sub").agg(F.sum("weight").alias("freq")).join(totals, group).filter(F.col("freq") >= F.ceil(F.lit(str(sigma)).cast("decimal(10,6)") * F.col("n"))).select(group, "sub", "freq")
            freq = mining.settled(freq)
            if freq.isEmpty():
                return out if out is not None else freq.select(group, F.lit(0).alias("k"), F.col("sub").alias("nodes"), "freq")
            level = freq.select(group, F.lit(k).alias("k"), F.col("sub").alias("nodes"), "freq")
            out = level if out is None else out.unionByName(level)
            rows = mining.settled(rows.join(freq.select(group, "sub"), [group, "sub"], "left_semi"))
            k += 1

    def with_predicates(self, paths: DataFrame, predicates: DataFrame) -> DataFrame:
        """Path logs with value predicates (tid, path, value) as one more node `@value` below their path."""
        return paths.unionByName(predicates.select("tid", F.concat("path", F.array(F.concat(F.lit("@"), F.col("value")))).alias("path")))

    # use
    def rewrite(self, queries: DataFrame, frequent: DataFrame, tau: int = 2, kind: str = "sym") -> DataFrame:
        return rewrite.rewrite_queries(queries, frequent, tau, kind)

    def simulate(self, queries: DataFrame, policy: str, capacity: int, n_queries: int, admission: str = "always", shards: int = 1) -> DataFrame:
        return cache.simulate(queries, [(policy, capacity, n_queries)], admission, shards)

    def metrics(self, trace: DataFrame) -> DataFrame:
        out = metrics.cost_saving_ratio(trace)
        for more in (metrics.average_response(trace), metrics.hit_rate(trace)):
            out = out.join(more, list(metrics.RUN))
        return out

    # SQL
    def register(self, guide: Guide, log: DataFrame | None = None, frequent: DataFrame | None = None, trace: DataFrame | None = None) -> None:
        """Views guide, covers, log_dict, frequent and cache_trace; functions rooted_subtrees(nodes) and pattern_includes(p, q)."""
        guide.df(self.spark).createOrReplaceTempView("guide")
        covers_df(self.spark, guide, "witness").createOrReplaceTempView("covers")
        for name, df in (("log_dict", None if log is None else logs.dictionary(log)), ("frequent", frequent), ("cache_trace", trace)):
            if df is not None:
                df.createOrReplaceTempView(name)
        from .functions.inclusion import Tester

        parents = guide.parents

        @F.udtf(returnType="nodes array<int>")
        class RootedSubtrees:
            def eval(self, nodes):
                todo = [[1]]
                while todo:
                    own = todo.pop()
                    if len(own) > 1:
                        yield (own,)
                    todo += [[*own, x] for x in nodes if x > own[-1] and parents[x - 1] in own]

        self.spark.udtf.register("rooted_subtrees", RootedSubtrees)
        self.spark.udf.register("pattern_includes", lambda p, q: Tester(guide)(p, q), "boolean")

    def includes(self, pairs: DataFrame, guide: Guide, mode: str = "witness") -> DataFrame:
        return includes(pairs, guide, mode)
