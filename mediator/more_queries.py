"""Queries of single parts: thresholds, bridging, measures, caches, samples, views, sinks and streams."""

from __future__ import annotations

import uuid
from functools import reduce

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .functions import names as N
from .functions import tables
from .model import ProblemSpec
from .operators import clustering as C
from .operators import qef, similarity_join, synopsis, transforms, validity, views
from .plans import measures, search, workload
from .plans.problem import Problem
from .queries import CHOOSE, DATA_WEIGHTS, R6, SEARCH_WEIGHTS, SIZES, _candidates, _data_scores, _drawn_sets, _events_stream, _first_suppliers, _gold_native, _ids, _native, _part_names, _scale, _subset_scores
from .scratch import shared_folder, written
from .sources import catalog, remote, sinks
from .sources.catalog import build_universe, table
from .streaming import resolve
from .streaming import signatures as stream


def _all(parts) -> DataFrame:
    return reduce(DataFrame.unionAll, parts)


# Similarity and matching -----------------------------------------------------------------------------------------------------


def similarity_equality(spark, sf_dir):
    """Names that are equal but for case, among the columns of all tables."""
    attributes, _ = _native(spark, sf_dir)
    names = attributes.select(F.when(F.col("pos") % 2 == 0, F.upper("name")).otherwise(F.col("name")).alias("name")).distinct()
    return similarity_join.brute_pairs(names, 1.0, N.equality).select("x", "y", R6("sim").alias("sim"))


def similarity_mean(spark, sf_dir):
    """Weighted mean of two measures: grams twice, edits once."""
    return similarity_join.brute_pairs(_part_names(spark, sf_dir), 0.7, N.combine({"grams": 2.0, "edit": 1.0})).select("x", "y", R6("sim").alias("sim"))


def similarity_hook(spark, sf_dir):
    """A user's own measure, registered by name: the share of the longer name that a common start covers."""

    def start(a, b):
        longest = F.greatest(F.length(a), F.length(b))
        same = F.transform(F.sequence(F.lit(1), F.greatest(longest, F.lit(1))), lambda i: F.when(F.substring(a, F.lit(1), i) == F.substring(b, F.lit(1), i), F.least(i, F.length(a))).otherwise(0))
        return F.when(longest > 0, F.array_max(same) / longest).otherwise(F.lit(0.0))

    N.register("start", start)
    return similarity_join.brute_pairs(_part_names(spark, sf_dir), 0.75, N.MEASURES["start"]).filter("x <> y").select("x", "y", R6("sim").alias("sim"))


def similarity_compound(spark, sf_dir):
    """Elements of several columns: first and last column of each two tables, by the grams of both."""
    attributes, _ = _native(spark, sf_dir)
    ends = attributes.groupBy("source_id").agg(F.array(F.min_by("name", "pos"), F.max_by("name", "pos")).alias("members"))
    a, b = ends.select(F.col("source_id").alias("x"), F.col("members").alias("mx")), ends.select(F.col("source_id").alias("y"), F.col("members").alias("my"))
    return a.join(b, F.col("x") < F.col("y")).select("x", "y", R6(N.compound(F.col("mx"), F.col("my"))).alias("sim"))


def theta_join_similarity(spark, sf_dir):
    """Edges of the native tables by band of similarity: what a higher threshold leaves out."""
    _, edges = _native(spark, sf_dir)
    return edges.groupBy((F.floor(F.col("sim") * 10 + 1e-9) / 10).alias("band")).agg(F.count(F.lit(1)).alias("n"))


def theta_sweep(spark, sf_dir):
    """GAs, attributes in them and quality of the native tables as the threshold rises."""
    attributes, edges = _native(spark, sf_dir)
    out = []
    for theta in (0.75, 0.8, 0.9):
        q = C.ga_quality(written(C.match(attributes, edges, theta), "mediated"), edges)
        out.append(q.agg(F.count(F.lit(1)).alias("n_gas"), F.sum("n_attributes").alias("n_attributes"), R6(F.avg("quality")).alias("f1")).select(F.lit(theta).alias("theta"), "n_gas", "n_attributes", "f1"))
    return _all(out)


def match_bridged_quality(spark, sf_dir):
    """Quality of each GA with a constraint that ties two dissimilar columns; that GA's own is the largest similarity in it."""
    attributes, edges = _native(spark, sf_dir)
    med = written(C.match(attributes, edges, constraints=_ids(attributes, "documents.text", "pages.html")), "mediated")
    every = similarity_join.edges(attributes, 0.0001)
    return C.ga_quality(med, every).join(C.render(med, attributes), "ga_id").select("members", "n_attributes", "from_constraint", R6("quality").alias("quality"))


def match_dissimilar_constraint(spark, sf_dir):
    """A constraint whose columns are below the threshold and find no partner: kept, with the similarity they have."""
    attributes, edges = _native(spark, sf_dir)
    med = written(C.match(attributes, edges, constraints=_ids(attributes, "orders.o_orderdate", "lineitem.l_shipdate")), "mediated")
    own = C.ga_quality(med, similarity_join.edges(attributes, 0.0001)).filter("from_constraint")
    return own.join(C.render(med, attributes), "ga_id").select("members", R6("quality").alias("quality"))


def match_null_schema(spark, sf_dir):
    """A pinned source without a match: no schema."""
    attributes, edges = _native(spark, sf_dir)
    med = written(C.match(attributes, edges), "mediated")
    sizes = [C.finish(med, spark.createDataFrame([(s,)], "source_id string")).agg(F.countDistinct("ga_id").alias("n_gas")).select(F.lit(s).alias("pinned"), "n_gas") for s in ("events", "orders")]
    return _all(sizes)


def match_beta(spark, sf_dir):
    """GAs of at least three attributes."""
    attributes, edges = _native(spark, sf_dir)
    return C.render(C.apply_beta(written(C.match(attributes, edges), "mediated"), 3), attributes).select("members")


def match_conflict(spark, sf_dir):
    """Two equal names in one source, one in another and a near one in a third: each of the two finds one partner, also in rounds of shuffles."""
    rows = [("a", 0, "title", ["title"], "string"), ("a", 1, "title", ["title"], "string"), ("b", 0, "title", ["title"], "string"), ("c", 0, "titles", ["titles"], "string")]
    attributes = catalog.attributes_frame(spark, rows)
    edges = written(similarity_join.edges(attributes, 0.5), "edges")
    forms = {"one task": {}, "rounds": {"prune": True}}
    return _all([C.match(attributes, edges, **o).select(F.lit(n).alias("form"), "ga_id", "attr_id") for n, o in forms.items()])


def cluster_elimination(spark, sf_dir):
    """Attributes still considered and pairs of clusters compared in each round of matching, with and without leaving out clusters that have no similar partner."""
    attributes, edges = _native(spark, sf_dir)
    one = attributes.select(F.lit(0).cast("long").alias("cand_id"), "source_id").distinct()
    rows = []
    for prune in (True, False):
        stats: list = []
        C.match_many(one, attributes, edges, prune=prune, stats=stats)
        rows += [(prune, *r) for r in stats]
    return spark.createDataFrame(rows, "eliminated boolean, round int, n_attributes long, n_pairs long, n_merges long")


def match_hosts(spark, sf_dir):
    """Many small sources: web hosts by the field names and tags of their pages."""
    u = build_universe(spark, sf_dir, "host")
    attributes = written(u.attributes, "attributes")
    found = C.match(attributes, written(similarity_join.edges(attributes, 0.75), "edges"))
    return C.render(found, attributes).select("members")


def match_supplier_first_round(spark, sf_dir):
    """Equal names of different suppliers: what the first round can merge at similarity 1."""
    u = build_universe(spark, sf_dir, "supplier")
    n = u.attributes.groupBy("name").agg(F.count_distinct("source_id").alias("n_sources"))
    return n.filter("n_sources > 1").select("name", "n_sources")


def false_gas(spark, sf_dir):
    """GAs of the native tables that are not of one concept."""
    attributes, edges = _native(spark, sf_dir)
    found = measures.true_gas(written(C.match(attributes, edges), "mediated"), _gold_native(attributes))
    return found.agg(F.count(F.lit(1)).alias("n_gas"), F.count_if("pure").alias("n_true"), F.count_if(~F.col("pure")).alias("n_false"))


def solution_feasibility(spark, sf_dir):
    """Every rule of the problem that a broken solution breaks."""
    med = spark.createDataFrame([(1, 10, "a"), (1, 11, "a"), (2, 20, "b"), (2, 30, "c")], "ga_id long, attr_id long, source_id string")
    quality = spark.createDataFrame([(1, 2, 0.9, False), (2, 2, 0.5, False), (3, 1, 0.9, False)], "ga_id long, n_attributes long, quality double, from_constraint boolean")
    ids = lambda s: spark.createDataFrame([(x,) for x in s], "source_id string")
    ties = spark.createDataFrame([(7, 20), (7, 10)], "ga_id long, attr_id long")
    return validity.check(med, quality, ids("abc"), ids("ad"), ties, 2, 0.75, 2)


def integrated_view(spark, sf_dir):
    """All tables read through the GAs found over them: values that each source has under each."""
    attributes, edges = _native(spark, sf_dir)
    gas = views.named_gas(C.match(attributes, edges), attributes)
    view = views.union_view({t: table(spark, sf_dir, t) for t in catalog.TABLES}, gas)
    long = view.groupBy("source_id").agg(*[F.count(f"`{g}`").alias(g) for g in gas]).unpivot("source_id", [f"`{g}`" for g in gas], "ga", "n_values")
    return long.filter("n_values > 0").select("source_id", F.translate("ga", "`", "").alias("ga"), "n_values")


# Quality functions -----------------------------------------------------------------------------------------------------------


def qef_registry(spark, sf_dir):
    """Scores by registered name, one of them a user's: the smallest cardinality in a set, by that of the largest source."""

    def smallest(candidates, sources):
        top = sources.agg(F.max("cardinality").alias("top"))
        own = candidates.join(sources.select("source_id", "cardinality"), "source_id").groupBy("cand_id").agg(F.min("cardinality").alias("low"))
        return own.join(F.broadcast(top)).select("cand_id", (F.col("low") / F.col("top")).alias("value"))

    qef.register("smallest", smallest)
    u = build_universe(spark, sf_dir, "supplier")
    got = qef.score(_candidates(spark, SIZES), u.sources, {"card": ("cardinality",), "acctbal": ("wsum", "acctbal"), "smallest": ("smallest",)})
    return got.select("cand_id", *[R6(c).alias(c) for c in ("card", "acctbal", "smallest")])


class _Positive:
    """The share of a set's sources with a positive value."""

    def __init__(self, values: list[float]):
        self.good = [v > 0 for v in values]

    def __call__(self, sets, problem):
        there = sets >= 0
        return (there & np.array(self.good)[sets]).sum(axis=1) / np.maximum(there.sum(axis=1), 1)


def own_qef_best_subset(spark, sf_dir):
    """Search with a quality function of the user's own: the share of the sources with a positive balance."""
    u = _first_suppliers(spark, sf_dir)
    problem = Problem.of(u, exact=True, matching=False)
    balance = {r["source_id"]: r["q"] for r in u.sources.select("source_id", F.col("characteristics")["acctbal"].alias("q")).collect()}
    problem.add_qef("positive", _Positive([balance[s] for s in problem.ids]))
    jobs = [("", "tabu", ProblemSpec(m, {"cardinality": 0.6, "positive": 0.4}), seed) for m in range(1, CHOOSE + 1) for seed in range(2)]
    return search.walks(spark, problem, jobs).agg(R6(F.max("q")).alias("q"))


def weight_perturbation(spark, sf_dir):
    """The optimum over twelve suppliers as each weight in turn grows by 15 % against the others."""
    scores = _subset_scores(spark, sf_dir)
    out = []
    for name in DATA_WEIGHTS:
        weights = {n: w * (1.15 if n == name else 1.0) for n, w in DATA_WEIGHTS.items()}
        total = sum(weights.values())
        q = sum((F.col(c) * (w / total) for c, w in weights.items()), F.lit(0.0))
        out.append(scores.select("cand_id", "sources", q.alias("q")).orderBy(F.desc(R6("q")), "cand_id").limit(1).select(F.lit(name).alias("weight"), "sources", R6("q").alias("q")))
    return _all(out)


def optimality_gap(spark, sf_dir):
    """How far each method stays behind the best of all sets of at most four of twelve suppliers."""
    top = _subset_scores(spark, sf_dir)
    top = top.join(qef.overall(top, DATA_WEIGHTS), "cand_id").agg(F.max("q").alias("top"))
    problem = Problem.of(_first_suppliers(spark, sf_dir), {"acctbal": "higher"}, exact=True, matching=False)
    jobs = [("", method, ProblemSpec(m, SEARCH_WEIGHTS), seed) for method in search.METHODS if method != "take_all" for m in range(1, CHOOSE + 1) for seed in range(4)]
    found = search.walks(spark, problem, jobs, **{m: {"budget": 1500} for m in ("local", "anneal", "swarm")})
    return found.groupBy("method").agg(F.max("q").alias("q")).join(F.broadcast(top)).select("method", F.round(F.col("top") - F.col("q"), 6).alias("gap"))


def overall_quality_fixed_sets(spark, sf_dir):
    """Weighted quality of nested sets of suppliers."""
    scores = _data_scores(spark, sf_dir, "supplier", _candidates(spark, SIZES))
    q = qef.overall(scores, {"card": 0.5, "coverage": 0.3, "redundancy": 0.2})
    return q.select("cand_id", F.round("q", 5).alias("q"))


# Signatures ------------------------------------------------------------------------------------------------------------------


def signature_cache(spark, sf_dir):
    """Signatures from a store: the first call builds those of half the suppliers, the second only the rest."""
    tuples = build_universe(spark, sf_dir, "supplier").tuples
    store = synopsis.Store(spark, f"{shared_folder(spark)}/store-{uuid.uuid4().hex}", 64)
    store.get(tuples.filter(F.col("source_id").cast("long") % 2 == 0))
    return store.get(tuples)


def pcsa_merge(spark, sf_dir):
    """Signatures of two halves of the tuples, merged."""
    tuples = build_universe(spark, sf_dir, "supplier").tuples
    half = F.col("tuple_key").cast("long") % 2 == 0
    return synopsis.merge(synopsis.build(tuples.filter(half), 64), synopsis.build(tuples.filter(~half), 64))


def overlap_estimate(spark, sf_dir):
    """Common tuples of neighbouring suppliers from signatures alone, beside the exact number."""
    u = build_universe(spark, sf_dir, "supplier")
    pairs = spark.createDataFrame([(str(i), str(i + 1)) for i in range(9)], "s1 string, s2 string")
    signatures = written(synopsis.build(u.tuples, 256), "signatures")
    return synopsis.overlap(pairs, signatures, 256).select("s1", "s2", R6("n_common").alias("n_common"))


def pcsa_error_by_source(kind):
    """Estimate against exact count for each source of a universe alone, 256 bitmaps."""

    def query(spark, sf_dir):
        u = build_universe(spark, sf_dir, kind)
        est = synopsis.estimate(synopsis.build(u.tuples, 256), 256, key="source_id")
        return est.join(u.sources.select("source_id", "cardinality"), "source_id").select("source_id", "cardinality", R6("n_hat").alias("n_hat"))

    return query


def pcsa_error_all(kind):
    """Worst error over sets drawn from all sources of a universe, 4,096 bitmaps; at most 7 % is expected."""

    def query(spark, sf_dir):
        u = build_universe(spark, sf_dir, kind)
        cands = _drawn_sets(spark, u.sources)
        error = measures.union_error(synopsis.estimate(synopsis.union(cands, synopsis.build(u.tuples))), synopsis.exact_union(cands, u.tuples))
        return error.agg(F.count(F.lit(1)).alias("n"), R6(F.max("error")).alias("worst"), (F.max("error") <= 0.07).alias("within"))

    return query


def tuple_sample(spark, sf_dir):
    """A tenth of the tuples by their hash, the same tenth in every source, and the size it suggests for each."""
    got = synopsis.sampled(build_universe(spark, sf_dir, "supplier").tuples, 10)
    return got.groupBy("source_id").agg(F.count(F.lit(1)).alias("n_sampled"), (F.count(F.lit(1)) * 10).alias("n_estimate"))


# Workload --------------------------------------------------------------------------------------------------------------------


def zipf_cardinalities(spark, sf_dir):
    """Cardinalities of all synthetic sources before repeated draws fall together."""
    return workload.drawn_sources(spark, workload.SOURCES, _scale(spark, sf_dir)).select("source_id", "drawn")


def general_specialty_draw(spark, sf_dir):
    """Tuples of each half of the pool by kind of source."""
    scale = _scale(spark, sf_dir)
    pool = int(4_000_000 * scale)
    rows = workload.drawn_tuples(workload.drawn_sources(spark, 40, scale), pool)
    special = F.col("tuple_key").cast("long") >= pool // 2
    return rows.groupBy((F.substring("source_id", 2, 4).cast("int") % 2 == 1).alias("specialty_source")).agg(F.count_if(~special).alias("n_general"), F.count_if(special).alias("n_specialty"))


def mttf_wsum(spark, sf_dir):
    """Mean time to failure of nested sets of synthetic sources, weighted by cardinality."""
    sources = workload.universe(spark, 100, _scale(spark, sf_dir)).sources
    cands = spark.createDataFrame([(k, f"s{i:04d}") for k in (1, 5, 20, 100) for i in range(k)], "cand_id long, source_id string")
    return qef.wsum(cands, sources, "mttf").select("cand_id", F.round("value", 5).alias("value"))


# Sources, sinks, table functions, chains --------------------------------------------------------------------------------------


def remote_sources(spark, sf_dir):
    """Sources behind any reader of the engine, described by options: tuples and cardinality of two tables."""
    described = [
        remote.Remote("orders", "parquet", {"path": f"{sf_dir}/orders.parquet"}, ["o_orderkey"]),
        remote.Remote("parts", "parquet", {"path": f"{sf_dir}/part.parquet"}, ["p_partkey", "p_brand"]),
    ]
    return catalog.cardinalities(remote.tuples(spark, described))


def bucketed_signatures(spark, sf_dir):
    """Signatures as a bucketed table, read back and combined without a shuffle of the table."""
    signatures = synopsis.build(build_universe(spark, sf_dir, "supplier").tuples, 64)
    name = sinks.write_bucketed(signatures, ["source_id"], f"mediator_signatures_{uuid.uuid4().hex}", 8)
    return spark.table(name).groupBy("source_id").agg(F.count(F.lit(1)).alias("n_buckets"), F.bit_or("bits").alias("bits"))


def transform_chain(spark, sf_dir):
    """Tuples to signatures to estimates as a chain of transformations."""
    tuples = build_universe(spark, sf_dir, "supplier").tuples
    return tuples.transform(transforms.signed(256)).transform(transforms.estimated(256, "source_id")).transform(transforms.top("n_hat", 5, "source_id")).select("source_id", R6("n_hat").alias("n_hat"))


def solve_sources(spark, sf_dir):
    """A solve as a table function: the sources chosen from cardinalities and a size bound."""
    tables.register(spark)
    sources = build_universe(spark, sf_dir, "supplier").sources
    sources.select("source_id", "cardinality").createOrReplaceTempView("mediator_described")
    return spark.sql("SELECT source_id, cardinality FROM solve_sources(TABLE(SELECT source_id, cardinality FROM mediator_described) WITH SINGLE PARTITION ORDER BY (cardinality DESC, source_id), 4)")


# Streams ---------------------------------------------------------------------------------------------------------------------


def _run(spark, df, mode):
    return stream.run_once(spark, df, f"s_{uuid.uuid4().hex}", mode)


def stream_sessions(spark, sf_dir):
    """Sessions of each user with gaps of at most 30 minutes; those that the watermark has not closed at the end of the input are missing, so complete mode gives all."""
    got = _run(spark, stream.sessions(_events_stream(spark, sf_dir)), "complete")
    return got.select("user_id", F.date_format("start", "yyyy-MM-dd HH:mm:ss").alias("start"), "n_events")


def stream_sliding_windows(spark, sf_dir):
    """Events of windows of two days that start each day."""
    got = _run(spark, stream.window_coverage(_events_stream(spark, sf_dir), "2 days", "1 day"), "complete")
    return got.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n_events")


def stream_static_join(spark, sf_dir):
    """Events of the stream by the segment of their user in a table."""
    customers = table(spark, sf_dir, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment")
    got = _events_stream(spark, sf_dir).join(customers, "user_id").groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n_events"))
    return _run(spark, got, "complete")


def stream_distinct_events(spark, sf_dir):
    """Events without repeats of an id."""
    got = _run(spark, stream.distinct_events(_events_stream(spark, sf_dir)), "append")
    return got.groupBy("event_type").agg(F.count(F.lit(1)).alias("n_events"))


def stream_click_to_purchase(spark, sf_dir):
    """Purchases within an hour after a click of the same user."""
    got = _run(spark, stream.click_to_purchase(_events_stream(spark, sf_dir)), "append")
    return got.groupBy("user_id").agg(F.count(F.lit(1)).alias("n_pairs"))


def stream_resolve(spark, sf_dir):
    """Solve again whenever a micro-batch of the stream moves the size of the union by a tenth."""
    return resolve.run(spark, _events_stream(spark, sf_dir), m=3, least_change=0.1).select("batch", "n_sources", "solved", "sources")


QUERIES = {
    "similarity_equality": similarity_equality,
    "similarity_mean": similarity_mean,
    "similarity_hook": similarity_hook,
    "similarity_compound": similarity_compound,
    "theta_join_similarity": theta_join_similarity,
    "theta_sweep": theta_sweep,
    "match_bridged_quality": match_bridged_quality,
    "match_dissimilar_constraint": match_dissimilar_constraint,
    "match_null_schema": match_null_schema,
    "match_beta": match_beta,
    "match_conflict": match_conflict,
    "cluster_elimination": cluster_elimination,
    "match_hosts": match_hosts,
    "match_supplier_first_round": match_supplier_first_round,
    "false_gas": false_gas,
    "solution_feasibility": solution_feasibility,
    "integrated_view": integrated_view,
    "qef_registry": qef_registry,
    "own_qef_best_subset": own_qef_best_subset,
    "weight_perturbation": weight_perturbation,
    "optimality_gap": optimality_gap,
    "overall_quality_fixed_sets": overall_quality_fixed_sets,
    "signature_cache": signature_cache,
    "pcsa_merge": pcsa_merge,
    "overlap_estimate": overlap_estimate,
    "pcsa_users": pcsa_error_by_source("user"),
    "pcsa_documents": pcsa_error_by_source("document"),
    "pcsa_hosts": pcsa_error_by_source("host"),
    "pcsa_error_all_users": pcsa_error_all("user"),
    "pcsa_error_all_documents": pcsa_error_all("document"),
    "pcsa_error_all_hosts": pcsa_error_all("host"),
    "tuple_sample": tuple_sample,
    "zipf_cardinalities": zipf_cardinalities,
    "general_specialty_draw": general_specialty_draw,
    "mttf_wsum": mttf_wsum,
    "remote_sources": remote_sources,
    "bucketed_signatures": bucketed_signatures,
    "transform_chain": transform_chain,
    "solve_sources": solve_sources,
    "stream_sessions": stream_sessions,
    "stream_sliding_windows": stream_sliding_windows,
    "stream_static_join": stream_static_join,
    "stream_distinct_events": stream_distinct_events,
    "stream_click_to_purchase": stream_click_to_purchase,
    "stream_resolve": stream_resolve,
}
