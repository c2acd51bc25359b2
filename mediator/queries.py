"""One query for each method, variant, baseline, measure and workload."""

from __future__ import annotations

import json
import uuid

import numpy as np
from pyspark.sql import DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .functions import names as N
from .model import DEFAULT_WEIGHTS, ProblemSpec, rebalance, scaled
from .operators import clustering as C
from .operators import qef, similarity_join, synopsis, validity
from .plans import measures, search, workload
from .plans.problem import Problem
from .scratch import written
from .sources import catalog
from .sources.catalog import build_universe, table
from .streaming import signatures as stream

R6 = lambda c: F.round(c, 6)


def _named(mediated: DataFrame, attributes: DataFrame) -> DataFrame:
    """ga (its least source.attribute), source_id, name."""
    rows = mediated.join(attributes.select("attr_id", "name"), "attr_id").withColumn("full", F.concat_ws(".", "source_id", "name"))
    return rows.select(F.min("full").over(W.partitionBy("ga_id")).alias("ga"), "source_id", "name")


def _native(spark, sf_dir):
    attributes = written(catalog.table_attributes(spark, sf_dir), "attributes")
    return attributes, written(similarity_join.edges(attributes, 0.5), "edges")


def _supplier(spark, sf_dir, theta=0.75):
    """(universe, pairs of similar names): both are computed once, however often they are read."""
    u = build_universe(spark, sf_dir, "supplier")
    u.attributes = written(u.attributes, "attributes")
    return u, written(similarity_join.name_pairs(u.attributes, theta), "name-pairs")


def attr_catalog(spark, sf_dir):
    return _native(spark, sf_dir)[0].select("source_id", "pos", "name")


def name_grams(spark, sf_dir):
    return table(spark, sf_dir, "part").select("p_name").distinct().select("p_name", F.explode(N.grams(F.col("p_name"))).alias("gram"))


def _part_names(spark, sf_dir):
    return table(spark, sf_dir, "part").select(F.col("p_name").alias("name")).distinct()


def name_similarity_pairs(spark, sf_dir):
    return similarity_join.brute_pairs(_part_names(spark, sf_dir), 0.75).select("x", "y", R6("sim").alias("sim"))


def similarity_prefix_join(spark, sf_dir):
    return similarity_join.prefix_pairs(_part_names(spark, sf_dir), 0.75).select("x", "y", R6("sim").alias("sim"))


def similarity_minhash_join(spark, sf_dir):
    return similarity_join.minhash_pairs(_part_names(spark, sf_dir), 0.75).select("x", "y", R6("sim").alias("sim"))


def similarity_edit(spark, sf_dir):
    return similarity_join.brute_pairs(_part_names(spark, sf_dir), 0.8, N.edit_ratio).select("x", "y", R6("sim").alias("sim"))


def similarity_combined(spark, sf_dir):
    measure = N.combine({"grams": 1.0, "tokens": 1.0}, "max")
    return similarity_join.brute_pairs(_part_names(spark, sf_dir), 0.75, measure).select("x", "y", R6("sim").alias("sim"))


def value_overlap_columns(spark, sf_dir):
    t = lambda name, c: table(spark, sf_dir, name).select(c)
    columns = {"orders.o_custkey": t("orders", "o_custkey"), "customer.c_custkey": t("customer", "c_custkey"), "lineitem.l_suppkey": t("lineitem", "l_suppkey"), "supplier.s_suppkey": t("supplier", "s_suppkey"), "lineitem.l_partkey": t("lineitem", "l_partkey"), "part.p_partkey": t("part", "p_partkey")}
    return similarity_join.value_overlap(columns).select("x", "y", F.col("both").alias("n_both"), R6("sim").alias("sim"))


def match_native(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return _named(C.match(attributes, edges), attributes)


def match_native_rounds(spark, sf_dir):
    """The same by rounds of joins and windows."""
    attributes, edges = _native(spark, sf_dir)
    return _named(C.match(attributes, edges, prune=True), attributes)


def match_native_unpruned(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return _named(C.match(attributes, edges, prune=False), attributes)


def match_native_quality(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    med = written(C.match(attributes, edges), "mediated")
    q = C.ga_quality(med, edges)
    return q.agg(F.count(F.lit(1)).alias("n_gas"), F.sum("n_attributes").alias("n_attributes"), R6(F.avg("quality")).alias("f1"))


def match_components(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return _named(C.components(attributes, edges), attributes)


def _ids(attributes, *full):
    rows = attributes.withColumn("full", F.concat_ws(".", "source_id", "name")).filter(F.col("full").isin(*full))
    return rows.select(F.lit(0).cast("long").alias("ga_id"), "attr_id")


def match_bridged(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return _named(C.match(attributes, edges, constraints=_ids(attributes, "documents.text", "pages.html")), attributes)


def match_literal_retire(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return _named(C.match(attributes, edges, retire="drop", stop="flag"), attributes)


def match_linkage(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    every = written(similarity_join.edges(attributes, 0.0001), "edges")
    out = None
    for kind in ("max", "mean", "min"):
        n = C.match(attributes, every, linkage=kind).agg(F.count_distinct("ga_id").alias("n_gas"), F.count(F.lit(1)).alias("n_attributes")).select(F.lit(kind).alias("linkage"), "n_gas", "n_attributes")
        out = n if out is None else out.unionAll(n)
    return out


def match_flag_stop(spark, sf_dir):
    """Both stop rules on the languages in which each source of documents has text. Equal names merge two by two, so the flag rule ends where every language has an even number of clusters left."""
    docs = table(spark, sf_dir, "documents").filter("text <> '' AND lang <> '' AND source IS NOT NULL")
    langs = docs.select(F.col("source").alias("source_id"), F.lower("lang").alias("name")).distinct()
    attributes = written(langs.select(catalog.hashed_id("source_id", "name").alias("attr_id"), "source_id", "name"), "attributes")
    edges = written(similarity_join.edges(attributes, 1.0, "brute", measure=N.equality), "edges")
    out = None
    for stop in ("fixpoint", "flag"):
        q = C.ga_quality(C.match(attributes, edges, stop=stop), edges).agg(F.count(F.lit(1)).alias("n_gas"), F.round(F.avg("quality"), 5).alias("f1")).select(F.lit(stop).alias("stop"), "n_gas", "f1")
        out = q if out is None else out.unionAll(q)
    return out


def match_example(spark, sf_dir):
    """Two pairs of columns that are alike, with and without a GA that bridges them."""
    attributes, edges = _native(spark, sf_dir)
    four = attributes.filter(F.concat_ws(".", "source_id", "name").isin("customer.c_custkey", "orders.o_custkey", "documents.doc_id", "labels.doc_id"))
    bridge = _ids(four, "customer.c_custkey", "documents.doc_id")
    free, tied = C.render(C.match(four, edges), four), C.render(C.match(four, edges, constraints=bridge), four)
    return free.select(F.lit("free").alias("case"), "members").unionAll(tied.select(F.lit("bridged").alias("case"), "members"))


def match_supplier(spark, sf_dir):
    u, pairs = _supplier(spark, sf_dir)
    return _named(C.match_by_name(u.attributes, pairs), u.attributes)


def match_many_suppliers(spark, sf_dir):
    """Batched matching of ten candidate sets: suppliers 0 to k."""
    sets = _candidates(spark, range(2, 12))
    attributes = build_universe(spark, sf_dir, "supplier").attributes.join(sets.select("source_id").distinct(), "source_id", "left_semi")
    attributes = written(attributes, "attributes")  # of the sets' suppliers: edges to others would join nothing
    found = C.match_blocks(sets, attributes, written(similarity_join.edges(attributes), "edges"))
    return found.groupBy(F.col("cand").alias("cand_id")).agg(F.count_distinct("ga_id").alias("n_gas"), F.count(F.lit(1)).alias("n_attributes"))


def ga_listing(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return C.render(C.match(attributes, edges), attributes).select("members")


def mediated_union_view(spark, sf_dir):
    """Customers and suppliers seen through the GAs that match() finds over both, each named by its attribute without the prefix."""
    attributes, edges = _native(spark, sf_dir)
    found = C.match(attributes, edges).select("ga_id", "attr_id").join(attributes, "attr_id").filter(F.col("source_id").isin("customer", "supplier")).select("ga_id", "source_id", "name").collect()
    gas: dict = {}
    for r in found:
        gas.setdefault(r["ga_id"], {})[r["source_id"]] = r["name"]
    shared = sorted((g["customer"].split("_", 1)[-1], g) for g in gas.values() if len(g) == 2)
    views = []
    for source in ("customer", "supplier"):
        t = table(spark, sf_dir, source)
        views.append(t.select(F.lit(source).alias("source_id"), *[(R6(g[source]) if dict(t.dtypes)[g[source]] == "double" else F.col(g[source])).alias(n) for n, g in shared]))
    return views[0].unionByName(views[1])


BROKEN = [(1, 10, "a"), (1, 11, "a"), (2, 10, "a"), (2, 20, "b"), (3, 30, "c")]


def _broken(spark):
    return spark.createDataFrame(BROKEN, "ga_id long, attr_id long, source_id string")


def ga_validity(spark, sf_dir):
    """Parts grouped into GAs by name alone, with no regard to who sells them: suppliers of which such a GA holds two parts or more."""
    parts = table(spark, sf_dir, "part").select(F.col("p_partkey").alias("attr_id"), F.col("p_name").alias("ga_id"))
    sold = table(spark, sf_dir, "lineitem").select(F.col("l_partkey").alias("attr_id"), F.col("l_suppkey").cast("string").alias("source_id")).distinct()
    return validity.invalid_gas(sold.join(parts, "attr_id"))


def schema_validity(spark, sf_dir):
    return validity.schema_violations(_broken(spark), spark.createDataFrame([(s,) for s in "abcd"], "source_id string"))


def subsumption(spark, sf_dir):
    small = spark.createDataFrame([(1, 10), (1, 20), (2, 30), (3, 40), (3, 50)], "ga_id long, attr_id long")
    large = spark.createDataFrame([(7, 10), (7, 20), (7, 30), (8, 40), (9, 50)], "ga_id long, attr_id long")
    return validity.uncovered(small, large)


def source_cardinality(kind):
    def query(spark, sf_dir):
        return build_universe(spark, sf_dir, kind).sources.select("source_id", "cardinality")

    return query


def _candidates(spark, sizes, first=0):
    return spark.createDataFrame([(int(k), str(i)) for k in sizes for i in range(first, first + k)], "cand_id long, source_id string")


SIZES = (1, 2, 5, 8)


def _data_scores(spark, sf_dir, kind, cands, cooperative=None):
    u = build_universe(spark, sf_dir, kind)
    sources = u.sources if cooperative is None else u.sources.withColumn("cooperative", cooperative)
    shared = u.tuples.join(sources.filter("cooperative").select("source_id"), "source_id", "left_semi")
    size = shared.agg(F.count_distinct("tuple_key").alias("u"))
    scores = qef.data_scores(cands, sources, synopsis.exact_union(cands, shared), size)
    return scores.select("cand_id", *[R6(c).alias(c) for c in ("card", "coverage", "redundancy")])


def data_qefs_exact(spark, sf_dir):
    return _data_scores(spark, sf_dir, "supplier", _candidates(spark, SIZES))


def data_qefs_users(spark, sf_dir):
    return _data_scores(spark, sf_dir, "user", _candidates(spark, SIZES))


def data_qefs_documents(spark, sf_dir):
    cands = spark.createDataFrame([(k, f"src{i}") for k in SIZES for i in range(k)], "cand_id long, source_id string")
    return _data_scores(spark, sf_dir, "document", cands)


def uncooperative_qefs(spark, sf_dir):
    """Suppliers with an even key publish nothing."""
    return _data_scores(spark, sf_dir, "supplier", _candidates(spark, SIZES), F.col("source_id").cast("long") % 2 == 1)


def pcsa_signature(spark, sf_dir):
    return synopsis.build(build_universe(spark, sf_dir, "supplier").tuples, 64)


def pcsa_multihash(spark, sf_dir):
    return synopsis.build(build_universe(spark, sf_dir, "supplier").tuples, 8, "multihash")


def pcsa_basic(spark, sf_dir):
    return synopsis.build(build_universe(spark, sf_dir, "supplier").tuples, 1)


def pcsa_fold(spark, sf_dir):
    return synopsis.fold(synopsis.build(build_universe(spark, sf_dir, "supplier").tuples, 256), 256, 64)


def pcsa_union(spark, sf_dir):
    return synopsis.union(_candidates(spark, SIZES), synopsis.build(build_universe(spark, sf_dir, "supplier").tuples, 64))


def pcsa_estimate(correction):
    def query(spark, sf_dir):
        u = build_universe(spark, sf_dir, "supplier")
        est = synopsis.estimate(synopsis.union(_candidates(spark, SIZES), synopsis.build(u.tuples, 256)), 256, correction)
        return est.select("cand_id", R6("n_hat").alias("n_hat"))

    return query


def pcsa_error(spark, sf_dir):
    """Worst relative error over unions of 1 to 10 suppliers, 4,096 bitmaps; at most 7 % is expected."""
    u = build_universe(spark, sf_dir, "supplier")
    cands = _candidates(spark, range(1, 11))
    est = synopsis.estimate(synopsis.union(cands, synopsis.build(u.tuples)))
    return measures.union_error(est, synopsis.exact_union(cands, u.tuples)).agg(F.count(F.lit(1)).alias("n"), R6(F.max("error")).alias("worst"), (F.max("error") <= 0.07).alias("within"))


def bitmap_union_exact(spark, sf_dir):
    return synopsis.bitmap_union(_candidates(spark, SIZES), build_universe(spark, sf_dir, "supplier").tuples)


def native_sketches(kind):
    def query(spark, sf_dir):
        u = build_universe(spark, sf_dir, "supplier")
        cands = _candidates(spark, SIZES)
        est = synopsis.native_union(cands, synopsis.native(u.tuples, kind), kind)
        return measures.union_error(est, synopsis.exact_union(cands, u.tuples)).select("cand_id", "n", (F.col("error") <= 0.1).alias("within"))

    return query


def leave_one_out(spark, sf_dir):
    return synopsis.leave_one_out(_candidates(spark, (3, 5)), synopsis.build(build_universe(spark, sf_dir, "supplier").tuples, 16))


def pairwise_overlap(spark, sf_dir):
    return synopsis.pairwise_overlap(build_universe(spark, sf_dir, "supplier").tuples)


def wsum(direction):
    def query(spark, sf_dir):
        u = build_universe(spark, sf_dir, "supplier")
        return qef.wsum(_candidates(spark, SIZES), u.sources, "acctbal" if direction == "higher" else "delay", direction).select("cand_id", R6("value").alias("value"))

    return query


def char_aggregates(spark, sf_dir):
    u = build_universe(spark, sf_dir, "supplier")
    out = None
    for how in ("mean", "min", "max", "total", "share"):
        x = qef.aggregate(_candidates(spark, SIZES), u.sources, "acctbal", how).select("cand_id", F.lit(how).alias("how"), R6("value").alias("value"))
        out = x if out is None else out.unionAll(x)
    return out


TWELVE, CHOOSE = 12, 4
DATA_WEIGHTS = {"card": 0.25 / 0.75, "coverage": 0.2 / 0.75, "redundancy": 0.15 / 0.75, "acctbal": 0.15 / 0.75}


def _first_suppliers(spark, sf_dir):
    u = build_universe(spark, sf_dir, "supplier")
    keep = F.col("source_id").cast("long") < TWELVE
    return catalog.Universe(u.sources.filter(keep), u.attributes.filter(keep), u.tuples.filter(keep))


def _all_subsets(spark, universe, m):
    ids = universe.sources.select("source_id").withColumn("bit", F.row_number().over(W.partitionBy(F.lit(0)).orderBy(F.col("source_id").cast("long"))) - 1)
    sets = spark.range(1, 1 << TWELVE).select(F.col("id").alias("cand_id")).filter(F.bit_count("cand_id") <= m)
    return sets.join(F.broadcast(ids), F.expr("(shiftright(cand_id, bit) & 1) = 1")).select("cand_id", "source_id")


def _subset_scores(spark, sf_dir, m=CHOOSE):
    """Exhaustive: every set of at most m of the problem's twelve suppliers."""
    u = _first_suppliers(spark, sf_dir)
    cands = _all_subsets(spark, u, m)
    size = u.tuples.agg(F.count_distinct("tuple_key").alias("u"))
    data = qef.data_scores(cands, u.sources, synopsis.exact_union(cands, u.tuples), size)
    extra = qef.wsum(cands, u.sources, "acctbal").select("cand_id", F.col("value").alias("acctbal"))
    members = cands.groupBy("cand_id").agg(F.array_join(F.transform(F.sort_array(F.collect_list(F.col("source_id").cast("long"))), lambda x: x.cast("string")), ",").alias("sources"))
    return data.join(extra, "cand_id").join(members, "cand_id")


def _best(scores, weights):
    q = scores.join(qef.overall(scores, weights), "cand_id")
    return q.orderBy(F.desc(R6("q")), "cand_id").limit(1).select("sources", R6("q").alias("q"))


def best_subset_data_qefs(spark, sf_dir):
    return _best(_subset_scores(spark, sf_dir), DATA_WEIGHTS)


def constrained_best_subset(spark, sf_dir):
    scores = _subset_scores(spark, sf_dir)
    return _best(scores.filter("(cand_id & 3) = 3"), DATA_WEIGHTS)


def weight_sweep_card(spark, sf_dir):
    """The exact optimum's cardinality as the weight on it grows, all others equal."""
    scores = _subset_scores(spark, sf_dir)
    rows = scores.select("cand_id", "card", "sources", F.explode(F.array(*[F.struct(F.lit(i / 10).alias("w"), qef_sum(rebalance(DATA_WEIGHTS, "card", i / 10)).alias("q")) for i in range(1, 11)])).alias("x"))
    best = F.row_number().over(W.partitionBy("w").orderBy(F.desc(R6("q")), "cand_id"))
    return rows.select("cand_id", "card", "sources", F.col("x.w").alias("w"), F.col("x.q").alias("q")).withColumn("n", best).filter("n = 1").select("w", "sources", R6("card").alias("card"))


def qef_sum(weights):
    return sum((F.col(c) * w for c, w in weights.items()), F.lit(0.0))


SEARCH_WEIGHTS = {"cardinality": 0.25 / 0.75, "coverage": 0.2 / 0.75, "redundancy": 0.15 / 0.75, "acctbal": 0.15 / 0.75}


def _id_text(sources):
    ids = F.transform(F.from_json(sources, "array<string>"), lambda x: x.cast("long"))
    return F.array_join(F.transform(F.sort_array(ids), lambda x: x.cast("string")), ",")


def _heuristic(method, pins=(), universe=_first_suppliers, least=CHOOSE, **options):
    """Walks start from sets of m sources; with least below CHOOSE there are walks for each m from there, as smaller sets may be better and lie beyond worse ones."""
    def query(spark, sf_dir):
        problem = Problem.of(universe(spark, sf_dir), {"acctbal": "higher"}, exact=True, matching=False)
        sizes = range(max(least, len(pins)), CHOOSE + 1)
        jobs = [("", method, ProblemSpec(m, SEARCH_WEIGHTS, pin_sources=frozenset(pins)), seed) for m in sizes for seed in range(4)]
        found = search.walks(spark, problem, jobs, **{method: options})
        return found.select(_id_text("sources").alias("sources"), R6("q").alias("q")).orderBy(F.desc("q"), "sources").limit(1)

    return query


# The same over all suppliers, by search: no enumeration, so no SQL -----------------------------------------------------------


def _all_suppliers(spark, sf_dir):
    return build_universe(spark, sf_dir, "supplier")


def _tabu_all(spark, sf_dir, specs):
    """The best walk for each label over all suppliers: four for each m up to the label's."""
    problem = Problem.of(_all_suppliers(spark, sf_dir), {"acctbal": "higher"}, exact=True, matching=False)
    found = search.walks(spark, problem, [(label, "tabu", spec.edit(m=m), seed) for label, spec in specs.items() for m in range(max(1, len(spec.pin_sources)), spec.m + 1) for seed in range(4)], tabu={"budget": 10_000_000})
    first = F.row_number().over(W.partitionBy("label").orderBy(F.desc(R6("q")), _id_text("sources")))
    return found.withColumn("n", first).filter("n = 1")


def weight_sweep_all_suppliers(spark, sf_dir):
    specs = {str(i / 10): ProblemSpec(CHOOSE, rebalance(SEARCH_WEIGHTS, "cardinality", i / 10)) for i in range(1, 11)}
    card = F.get_json_object("scores", "$.cardinality").cast("double")
    return _tabu_all(spark, sf_dir, specs).select(F.col("label").cast("double").alias("w"), _id_text("sources").alias("sources"), R6(card).alias("card"))


def trace_all_suppliers(spark, sf_dir):
    """Best quality so far at each step of the best walk."""
    best = _tabu_all(spark, sf_dir, {"": ProblemSpec(CHOOSE, SEARCH_WEIGHTS)})
    steps = best.select(F.explode(F.from_json("trace", "array<array<string>>")).alias("x"))
    return steps.select(F.col("x")[0].cast("int").alias("step"), R6(F.col("x")[3].cast("double")).alias("best"))


def gain_all_suppliers(spark, sf_dir):
    """Change of the best quality as one more supplier may be chosen."""
    best = _tabu_all(spark, sf_dir, {str(m): ProblemSpec(m, SEARCH_WEIGHTS) for m in range(1, CHOOSE + 1)}).select(F.col("label").cast("int").alias("m"), "q")
    return best.select("m", R6("q").alias("q"), R6(F.col("q") - F.lag("q").over(W.partitionBy(F.lit(0)).orderBy("m"))).alias("gain"))


def solution_diff_all_suppliers(spark, sf_dir):
    """The unconstrained and the constrained solution side by side."""
    specs = {"free": ProblemSpec(CHOOSE, SEARCH_WEIGHTS), "constrained": ProblemSpec(CHOOSE, SEARCH_WEIGHTS, pin_sources=frozenset(("0", "1")))}
    rows = _tabu_all(spark, sf_dir, specs).select("label", F.explode(F.from_json("sources", "array<string>")).alias("source_id"))
    return rows.groupBy("source_id").agg(F.bool_or(F.col("label") == "free").alias("in_free"), F.bool_or(F.col("label") == "constrained").alias("in_constrained"))


def _drawn_sets(spark, sources, draws=3):
    """Candidate sets drawn by hash from all sources: draws of each size 1, 2, 5, 10, 20, ... and the whole universe."""
    n = sources.count()
    sizes = [k * 10**e for e in range(len(str(n))) for k in (1, 2, 5) if k * 10**e < n]
    sets = [(i, k) for i, k in enumerate([k for k in sizes for _ in range(draws)] + [n])]
    wanted = F.broadcast(spark.createDataFrame(sets, "cand_id long, size long"))
    place = F.row_number().over(W.partitionBy("cand_id").orderBy(F.md5(F.concat_ws(":", "cand_id", "source_id").cast("binary")), "source_id"))
    return sources.select("source_id").crossJoin(wanted).withColumn("place", place).filter("place <= size").select("cand_id", "source_id")


def data_qefs_all(kind):
    def query(spark, sf_dir):
        return _data_scores(spark, sf_dir, kind, _drawn_sets(spark, build_universe(spark, sf_dir, kind).sources))

    return query


def wsum_all_suppliers(spark, sf_dir):
    u = _all_suppliers(spark, sf_dir)
    cands = _drawn_sets(spark, u.sources)
    values = lambda name, direction: qef.wsum(cands, u.sources, name, direction).select("cand_id", R6("value").alias(name))
    return values("acctbal", "higher").join(values("delay", "lower"), "cand_id")


def pcsa_error_all_suppliers(spark, sf_dir):
    """Error of each correction over sets drawn from all suppliers, 4,096 bitmaps; at most 7 % is expected."""
    u = _all_suppliers(spark, sf_dir)
    cands = _drawn_sets(spark, u.sources)
    signatures, exact = synopsis.union(cands, synopsis.build(u.tuples)), synopsis.exact_union(cands, u.tuples)
    out = None
    for correction in ("none", "bias", "hybrid"):
        error = measures.union_error(synopsis.estimate(signatures, correction=correction), exact)
        x = error.agg(F.count(F.lit(1)).alias("n"), R6(F.max("error")).alias("worst"), (F.max("error") <= 0.07).alias("within")).select(F.lit(correction).alias("correction"), "n", "worst", "within")
        out = x if out is None else out.unionAll(x)
    return out


def _gold_native(attributes):
    """Concept of each attribute: its key or shared column, by the name without the table's prefix."""
    base = F.regexp_replace("name", r"^[a-z]{1,2}_(?=\w*(key|acctbal)$)", "")
    known = F.when(base.rlike("(custkey|suppkey|partkey|orderkey|nationkey|regionkey|acctbal)$") | F.col("name").isin("doc_id", "text"), base)
    return attributes.select("attr_id", known.alias("concept")).filter("concept IS NOT NULL")


def gold_native_pairs(spark, sf_dir):
    """Pairwise precision and recall of the flagship against keys and shared columns."""
    attributes, edges = _native(spark, sf_dir)
    med, gold = C.match(attributes, edges), _gold_native(attributes)
    pair = lambda df, k: df.alias("l").join(df.alias("r"), k).filter("l.attr_id < r.attr_id").select(F.col("l.attr_id").alias("a"), F.col("r.attr_id").alias("b"))
    p, g = pair(med, "ga_id"), pair(gold, "concept")
    counts = p.agg(F.count(F.lit(1)).alias("n_found")).crossJoin(g.agg(F.count(F.lit(1)).alias("n_gold"))).crossJoin(p.intersect(g).agg(F.count(F.lit(1)).alias("n_both")))
    return counts


def _supplier_gold(u):
    return u.attributes.select("attr_id", F.col("name").alias("concept"))


def true_ga_scores(spark, sf_dir):
    u, pairs = _supplier(spark, sf_dir)
    found = measures.true_gas(written(C.match_by_name(u.attributes, pairs), "mediated"), _supplier_gold(u))
    return found.agg(F.count(F.lit(1)).alias("n_gas"), F.count_if("pure").alias("n_pure"), F.coalesce(F.sum(F.when(F.col("pure"), F.col("n"))), F.lit(0)).alias("n_attributes"))


def missed_concepts(spark, sf_dir):
    u, pairs = _supplier(spark, sf_dir)
    return measures.missed(written(C.match_by_name(u.attributes, pairs), "mediated"), _supplier_gold(u), u.attributes)


def top_attributes_per_source(spark, sf_dir):
    return catalog.top_attributes(spark, sf_dir).select("l_suppkey", "p_name", "cents", F.col("pos").cast("int").alias("pos"))


def tuple_sets_ops(spark, sf_dir):
    t = build_universe(spark, sf_dir, "supplier").tuples
    a, b = (t.filter(F.col("source_id") == s).select("tuple_key") for s in ("0", "1"))
    out = a.union(b).distinct().select(F.lit("union").alias("op"), "tuple_key")
    return out.unionAll(a.intersect(b).select(F.lit("both").alias("op"), "tuple_key")).unionAll(a.exceptAll(b).select(F.lit("first only").alias("op"), "tuple_key"))


def coverage_rollup_region(spark, sf_dir):
    parts = table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey").distinct()
    s = table(spark, sf_dir, "supplier").select("s_suppkey", "s_nationkey")
    n = table(spark, sf_dir, "nation").select("n_nationkey", "n_regionkey")
    rows = parts.join(F.broadcast(s), F.col("l_suppkey") == F.col("s_suppkey")).join(F.broadcast(n), F.col("s_nationkey") == F.col("n_nationkey"))
    return rows.rollup("n_regionkey", "n_nationkey").agg(F.count_distinct("l_partkey").alias("n_parts"))


def coverage_cube_events(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_type", F.date_format("ts", "yyyy-MM").alias("month"), "props")
    return e.cube("event_type", "month").agg(F.count_distinct("props").alias("n_props"))


def score_pivot(spark, sf_dir):
    long = data_qefs_exact(spark, sf_dir).unpivot("cand_id", ["card", "coverage", "redundancy"], "qef", "value")
    return long.groupBy("qef").pivot("cand_id", list(SIZES)).agg(F.first("value")).select("qef", *[F.col(str(k)).alias(f"s{k}") for k in SIZES])


def score_unpivot(spark, sf_dir):
    return data_qefs_exact(spark, sf_dir).unpivot("cand_id", ["card", "coverage", "redundancy"], "qef", "value")


def asof_characteristic(spark, sf_dir):
    """The latest earlier value of the same user at each purchase: one sort by user and time, no range join."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "ts", "event_type", "value")
    micros = e.withColumn("us", F.unix_micros(F.col("ts").cast("timestamp")))
    w = W.partitionBy("user_id").orderBy("us").rangeBetween(W.unboundedPreceding, -1)
    return micros.withColumn("last", F.max(F.struct("us", "event_id", "value")).over(w)).filter("event_type = 'purchase'").select("event_id", R6("last.value").alias("last_value"))


def interval_join_events(spark, sf_dir):
    """Errors within an hour after a signup of the same user, joined by user and hour."""
    e = table(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("us"))
    hour = 3_600_000_000
    a = e.filter("event_type = 'signup'").select(F.col("event_id").alias("signup_id"), "user_id", F.col("us").alias("t"), F.explode(F.array(F.floor(F.col("us") / hour), F.floor(F.col("us") / hour) + 1)).alias("h"))
    b = e.filter("event_type = 'error'").select(F.col("event_id").alias("error_id"), "user_id", "us", F.floor(F.col("us") / hour).alias("h"))
    return a.join(b, ["user_id", "h"]).filter((F.col("us") >= F.col("t")) & (F.col("us") <= F.col("t") + hour)).select("signup_id", "error_id")


def sources_without_match(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return attributes.select("source_id").distinct().join(C.match(attributes, edges), "source_id", "left_anti")


def sources_with_match(spark, sf_dir):
    attributes, edges = _native(spark, sf_dir)
    return attributes.select("source_id").distinct().join(C.match(attributes, edges), "source_id", "left_semi")


def running_best_trace(spark, sf_dir):
    """Best quality so far over all subsets in the order of their numbers."""
    scores = _subset_scores(spark, sf_dir)
    q = qef.overall(scores, DATA_WEIGHTS)
    return q.select("cand_id", R6(F.max("q").over(W.partitionBy(F.lit(0)).orderBy("cand_id"))).alias("best"))


def cardinality_quantiles(spark, sf_dir):
    s = build_universe(spark, sf_dir, "supplier").sources
    return s.agg(*[F.round(F.percentile("cardinality", p), 3).alias(f"p{int(p * 100)}") for p in (0.1, 0.5, 0.9)])


def json_props_elements(spark, sf_dir):
    e = table(spark, sf_dir, "events")
    return e.select(F.explode(F.json_object_keys("props")).alias("element")).groupBy("element").agg(F.count(F.lit(1)).alias("n"))


def sql_functions(spark, sf_dir):
    """The SQL surface: inlined functions on part names."""
    N.register_sql(spark)
    names = _part_names(spark, sf_dir)
    names.createOrReplaceTempView("mediator_names")
    return spark.sql("SELECT a.name AS x, b.name AS y, round(name_similarity(a.name, b.name), 6) AS sim FROM mediator_names a JOIN mediator_names b ON a.name <= b.name WHERE name_similarity(a.name, b.name) >= 0.75")


def _events_stream(spark, sf_dir):
    return stream.event_stream(spark, f"{sf_dir}/events.parquet*", table(spark, sf_dir, "events").schema)


def stream_signature(spark, sf_dir):
    return stream.run_once(spark, stream.running_signature(_events_stream(spark, sf_dir), 16), f"sig_{uuid.uuid4().hex}", "complete")


def stream_window_coverage(spark, sf_dir):
    got = stream.run_once(spark, stream.window_coverage(_events_stream(spark, sf_dir)), f"win_{uuid.uuid4().hex}", "complete")
    return got.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n_events")


def lateral_top_parts(spark, sf_dir):
    """Each supplier's three largest parts by revenue, by a correlated subquery."""
    table(spark, sf_dir, "lineitem").select("l_suppkey", "l_partkey", F.round(F.col("l_extendedprice") * 100).cast("long").alias("cents")).groupBy("l_suppkey", "l_partkey").agg(F.sum("cents").alias("cents")).createOrReplaceTempView("mediator_revenue")
    table(spark, sf_dir, "supplier").select("s_suppkey").createOrReplaceTempView("mediator_suppliers")
    w = "row_number() OVER (PARTITION BY l_suppkey ORDER BY cents DESC, l_partkey)"
    return spark.sql(f"SELECT s_suppkey, l_partkey, cents FROM mediator_suppliers, LATERAL (SELECT l_partkey, cents FROM (SELECT *, {w} AS n FROM mediator_revenue) WHERE l_suppkey = s_suppkey AND n <= 3)")


def full_outer_solution_diff(spark, sf_dir):
    """The unconstrained and the constrained optimum side by side."""
    scores = _subset_scores(spark, sf_dir)
    one, two = (_best(s, DATA_WEIGHTS).select(F.explode(F.split("sources", ",")).alias("source_id")) for s in (scores, scores.filter("(cand_id & 3) = 3")))
    both = one.withColumn("f", F.lit(True)).join(two.withColumn("c", F.lit(True)), "source_id", "full")
    return both.select("source_id", F.col("f").isNotNull().alias("in_free"), F.col("c").isNotNull().alias("in_constrained"))


def trace_delta(spark, sf_dir):
    """Change of the best quality from each set size to the next."""
    scores = _subset_scores(spark, sf_dir)
    best = qef.overall(scores, DATA_WEIGHTS).groupBy(F.bit_count("cand_id").alias("n")).agg(F.max("q").alias("q"))
    return best.select("n", R6("q").alias("q"), R6(F.col("q") - F.lag("q").over(W.partitionBy(F.lit(0)).orderBy("n"))).alias("gain"))


def cardinality_ntile(spark, sf_dir):
    """Quartile of each supplier by cardinality, then name; ranks of a catalogue."""
    s = build_universe(spark, sf_dir, "supplier").sources
    return s.select("source_id", F.ntile(4).over(W.partitionBy(F.lit(0)).orderBy("cardinality", "source_id")).alias("quartile"))


def url_hosts(spark, sf_dir):
    pages = table(spark, sf_dir, "pages").select(F.regexp_extract("url", r"^https?://([^/?#]+)", 1).alias("host"))
    return pages.groupBy("host").agg(F.count(F.lit(1)).alias("n_pages"))


def coverage_grouping_sets(spark, sf_dir):
    e = table(spark, sf_dir, "events").select("event_type", F.date_format("ts", "yyyy-MM-dd").alias("day"), "props")
    sets = [[F.col("event_type")], [F.col("day")], []]
    return e.groupingSets(sets, "event_type", "day").agg(F.count_distinct("props").alias("n_props"))


def _scale(spark, sf_dir) -> float:
    """The scale factor of the tables, by which the synthetic universes shrink too."""
    return max(0.001, round(table(spark, sf_dir, "orders").count() / 1_500_000, 4))


def synthetic_sources(spark, sf_dir):
    """Cardinalities by power law, tuples from General and Specialty pools, MTTF: what the generator gives."""
    scale = _scale(spark, sf_dir)
    u = workload.universe(spark, 100, scale)
    half = int(4_000_000 * scale) // 2
    special = u.tuples.groupBy("source_id").agg(F.count_if(F.col("tuple_key").cast("long") >= half).alias("n_special"))
    return u.sources.join(special, "source_id").select("source_id", "cardinality", "n_special", F.round(F.col("characteristics")["mttf"], 3).alias("mttf"))


def perturbed_schemas(spark, sf_dir):
    rows, gold, _ = workload.schemas(1, 700)
    return spark.createDataFrame([(r[0], r[1], r[2], g) for r, g in zip(rows, gold, strict=True)], "source_id string, pos int, name string, concept string")


# Experiments on synthetic universes -----------------------------------------------------------------------------------------

#: Lets a walk end by its own 60 steps, or 20 without gain, and not by a number of evaluations.
UNCUT = {"budget": 10_000_000}


def _syn(spark, sf_dir, *sizes):
    """(universe, problem) for each number of sources; tuples are drawn and read once."""
    whole = workload.stored(workload.universe(spark, max(sizes), _scale(spark, sf_dir)))
    out = []
    for n in sizes:
        u = workload.first(whole, n)
        out.append((u, Problem.of(u, {"mttf": "higher"}, least_theta=0.75, b=workload.SIGNATURE_BITMAPS, fold=64)))
    return out


def _settings(u, problem, spec, wanted):
    pairs = sorted(problem.source_of.items())
    return {name: workload.constrained(spec, u, *workload.SETTINGS[name], pairs) for name in wanted}


def experiment_ga_quality(spark, sf_dir):
    """True GAs, attributes in them, missed and false ones, choosing 10 to 50 of 200 sources."""
    ((u, problem),) = _syn(spark, sf_dir, 200)
    jobs = [(str(m), "tabu", ProblemSpec(m), 0) for m in (10, 20, 30, 40, 50)]
    found = search.walks(spark, problem, jobs, tabu=UNCUT).collect()
    rows = []
    for r in found:
        chosen = set(json.loads(r["sources"]))
        s = measures.ga_scores([tuple(m) for m, _, _ in json.loads(r["gas"])], u.extra["gold"], {a: x for a, x in problem.source_of.items() if x in chosen})
        rows.append((int(r["label"]), s["true_gas"], s["attributes_in_true_gas"], s["missed"], s["false_gas"], round(s["precision"], 6), round(s["recall"], 6), round(r["q"], 6)))
    return spark.createDataFrame(rows, "m int, true_gas int, attributes_in_true_gas int, missed int, false_gas int, precision double, recall double, q double")


SOLVED = ("constraints", "q", "evaluations", "match_calls", "seconds")


def _solved(spark, u, problem, sizes):
    """One tabu solve for each m of sizes and each setting of constraints."""
    jobs = [(f"{m}|{name}", "tabu", spec, 0) for m in sizes for name, spec in _settings(u, problem, ProblemSpec(m), workload.SETTINGS).items()]
    found = search.walks(spark, problem, jobs, tabu=UNCUT)
    parts = F.split("label", "\\|")
    return found.select(parts[0].cast("int").alias("m"), parts[1].alias("constraints"), R6("q").alias("q"), "evaluations", "match_calls", F.round("seconds", 3).alias("seconds"))


def experiment_overall_quality(spark, sf_dir):
    """Overall quality, and the time to find it, by m and by constraints, 200 sources."""
    ((u, problem),) = _syn(spark, sf_dir, 200)
    return _solved(spark, u, problem, (10, 20, 30, 40, 50))


def experiment_time_by_m(spark, sf_dir):
    """Time and effort of one tabu solve by the number of sources to choose and constraints, 200 sources."""
    return experiment_overall_quality(spark, sf_dir).select("m", "constraints", "seconds", "evaluations", "match_calls")


def experiment_time(spark, sf_dir):
    """Time and effort of one tabu solve by universe size and constraints, 20 sources."""
    sizes, out = range(100, 800, 100), None
    for n, (u, problem) in zip(sizes, _syn(spark, sf_dir, *sizes), strict=True):
        got = _solved(spark, u, problem, (20,)).select(F.lit(n).alias("n_sources"), *SOLVED)
        out = got if out is None else out.unionAll(got)
    return out


#: Match calls that each walk of the comparison may make.
CALLS = 2_000


def experiment_search_methods(spark, sf_dir):
    """All methods on one problem, three seeds each, held to one number of match calls; time is what they needed for it."""
    ((u, problem),) = _syn(spark, sf_dir, 200)
    jobs = [("", method, ProblemSpec(20), seed) for method in search.METHODS for seed in range(3)]
    options = {m: {"budget": 10_000_000, "max_matches": CALLS} for m in ("tabu", "local", "anneal", "swarm")}
    options["tabu"] |= {"max_iter": 10_000, "restarts": 10_000}
    found = search.walks(spark, problem, jobs, **options)
    return found.groupBy("method").agg(R6(F.max("q")).alias("best_q"), R6(F.avg("q")).alias("mean_q"), R6(F.min("q")).alias("worst_q"), F.max("match_calls").alias("match_calls"), F.max("evaluations").alias("evaluations"), F.round(F.avg("seconds"), 3).alias("seconds"))


def experiment_tabu_variants(spark, sf_dir):
    """Tabu search without one of its parts each: random tenure, aspiration, a greedy start; and with restarts."""
    ((u, problem),) = _syn(spark, sf_dir, 200)
    variants = {"whole": {}, "fixed tenure": {"random_tenure": False}, "no aspiration": {"aspiration": False}, "short tenure": {"tenure": 2}, "three starts": {"restarts": 3, "max_iter": 120}}
    out = None
    for name, options in variants.items():
        got = search.walks(spark, problem, [(name, "tabu", ProblemSpec(10), seed) for seed in range(2)], tabu=UNCUT | options)
        got = got.groupBy(F.col("label").alias("variant")).agg(R6(F.max("q")).alias("best_q"), R6(F.avg("q")).alias("mean_q"), F.max("match_calls").alias("match_calls"))
        out = got if out is None else out.unionAll(got)
    return out


def pruning_effect(spark, sf_dir):
    """Match calls with and without the bound that rules neighbours out; the answer is the same."""
    ((u, problem),) = _syn(spark, sf_dir, 100)
    out = None
    for prune in (True, False):
        got = search.walks(spark, problem, [(str(prune), "tabu", ProblemSpec(5), 0)], tabu=UNCUT | {"prune": prune, "max_iter": 4})
        got = got.select((F.col("label") == "True").alias("pruned"), R6("q").alias("q"), "sources", "match_calls", "needless")
        out = got if out is None else out.unionAll(got)
    return out


def experiment_memory(spark, sf_dir):
    """Bytes that a search task holds by universe size, with 64 and with 4,096 bitmaps a source; 70 MB at most are published."""
    rows = []
    whole = workload.stored(workload.universe(spark, 700, _scale(spark, sf_dir)))
    for n in (100, 400, 700):
        for bitmaps in (64, workload.SIGNATURE_BITMAPS):
            size = Problem.of(workload.first(whole, n), {"mttf": "higher"}, least_theta=0.75, fold=bitmaps).nbytes()
            rows.append((n, bitmaps, size["signatures"], size["catalogue"], sum(size.values()) <= 70_000_000))
    return spark.createDataFrame(rows, "n_sources int, bitmaps int, signature_bytes long, catalogue_bytes long, within_70_mb boolean")


def experiment_weight_steering(spark, sf_dir):
    """Cardinality of the solution, as a share and in tuples, as its weight grows, with that of the largest sources as the ceiling."""
    ((u, problem),) = _syn(spark, sf_dir, 200)
    jobs = [(str(i / 10), "tabu", ProblemSpec(20, rebalance(DEFAULT_WEIGHTS, "cardinality", i / 10)), 0) for i in range(1, 11)]
    found = search.walks(spark, problem, jobs, tabu=UNCUT)
    share = F.get_json_object("scores", "$.cardinality").cast("double")
    top = float(np.sort(problem.cardinality)[-20:].sum())
    return found.select(F.col("label").cast("double").alias("weight"), share.alias("cardinality"), F.round(share * float(problem.total)).cast("long").alias("tuples"), R6(share * float(problem.total) / top).alias("of_ceiling"), R6("q").alias("q"))


def experiment_weight_perturbation(spark, sf_dir):
    """Sources and GAs that change when all weights move by up to 15 %, choosing 20 of 200."""
    ((u, problem),) = _syn(spark, sf_dir, 200)
    rng = np.random.default_rng(8)
    specs = [ProblemSpec(20)] + [ProblemSpec(20, scaled(DEFAULT_WEIGHTS, {n: float(rng.uniform(0.85, 1.15)) for n in DEFAULT_WEIGHTS})) for _ in range(10)]
    found = {int(r["label"]): r for r in search.walks(spark, problem, [(str(i), "tabu", s, 0) for i, s in enumerate(specs)], tabu=UNCUT).collect()}
    base = found[0]
    names = {a: g for a, g in u.extra["gold"].items()}
    gas = lambda r: {tuple(m) for m, _, _ in json.loads(r["gas"])}
    concepts = lambda r: {names[m[0]] for m, _, _ in json.loads(r["gas"])}
    rows = [(i, len(set(json.loads(base["sources"])) - set(json.loads(r["sources"]))), max(len(gas(base) - gas(r)), len(gas(r) - gas(base))), len(concepts(base) ^ concepts(r))) for i, r in sorted(found.items()) if i]
    return spark.createDataFrame(rows, "run int, sources_changed int, gas_changed int, concepts_changed int")


QUERIES = {
    "match_native": match_native,
    "match_native_rounds": match_native_rounds,
    "match_native_unpruned": match_native_unpruned,
    "attr_catalog": attr_catalog,
    "name_grams": name_grams,
    "name_similarity_pairs": name_similarity_pairs,
    "similarity_prefix_join": similarity_prefix_join,
    "similarity_minhash_join": similarity_minhash_join,
    "similarity_edit": similarity_edit,
    "similarity_combined": similarity_combined,
    "value_overlap_columns": value_overlap_columns,
    "match_native_quality": match_native_quality,
    "match_components": match_components,
    "match_bridged": match_bridged,
    "match_literal_retire": match_literal_retire,
    "match_linkage": match_linkage,
    "match_flag_stop": match_flag_stop,
    "match_example": match_example,
    "match_supplier": match_supplier,
    "match_many_suppliers": match_many_suppliers,
    "ga_listing": ga_listing,
    "mediated_union_view": mediated_union_view,
    "ga_validity": ga_validity,
    "schema_validity": schema_validity,
    "subsumption": subsumption,
    "cardinality_suppliers": source_cardinality("supplier"),
    "cardinality_users": source_cardinality("user"),
    "cardinality_documents": source_cardinality("document"),
    "cardinality_hosts": source_cardinality("host"),
    "data_qefs_exact": data_qefs_exact,
    "data_qefs_users": data_qefs_users,
    "data_qefs_documents": data_qefs_documents,
    "uncooperative_qefs": uncooperative_qefs,
    "pcsa_signature": pcsa_signature,
    "pcsa_multihash": pcsa_multihash,
    "pcsa_basic": pcsa_basic,
    "pcsa_fold": pcsa_fold,
    "pcsa_union": pcsa_union,
    "pcsa_estimate_raw": pcsa_estimate("none"),
    "pcsa_estimate_bias": pcsa_estimate("bias"),
    "pcsa_estimate": pcsa_estimate("hybrid"),
    "pcsa_error": pcsa_error,
    "bitmap_union_exact": bitmap_union_exact,
    "approx_distinct_hll": native_sketches("hll"),
    "approx_distinct_theta": native_sketches("theta"),
    "leave_one_out": leave_one_out,
    "pairwise_overlap": pairwise_overlap,
    "wsum_acctbal": wsum("higher"),
    "wsum_delay_lower": wsum("lower"),
    "char_aggregates": char_aggregates,
    "best_subset_data_qefs": best_subset_data_qefs,
    "constrained_best_subset": constrained_best_subset,
    "weight_sweep_card": weight_sweep_card,
    "tabu_best_subset": _heuristic("tabu"),
    "local_best_subset": _heuristic("local", budget=1500),
    "anneal_best_subset": _heuristic("anneal", budget=2000),
    "swarm_best_subset": _heuristic("swarm", budget=2000),
    "greedy_subset": _heuristic("greedy"),
    "top_cardinality_subset": _heuristic("top_cardinality"),
    "tabu_constrained_subset": _heuristic("tabu", pins=("0", "1")),
    "gold_native_pairs": gold_native_pairs,
    "true_ga_scores": true_ga_scores,
    "missed_concepts": missed_concepts,
    "top_attributes_per_source": top_attributes_per_source,
    "tuple_sets_ops": tuple_sets_ops,
    "coverage_rollup_region": coverage_rollup_region,
    "coverage_cube_events": coverage_cube_events,
    "score_pivot": score_pivot,
    "score_unpivot": score_unpivot,
    "asof_characteristic": asof_characteristic,
    "interval_join_events": interval_join_events,
    "sources_without_match": sources_without_match,
    "sources_with_match": sources_with_match,
    "running_best_trace": running_best_trace,
    "cardinality_quantiles": cardinality_quantiles,
    "json_props_elements": json_props_elements,
    "sql_functions": sql_functions,
    "lateral_top_parts": lateral_top_parts,
    "full_outer_solution_diff": full_outer_solution_diff,
    "trace_delta": trace_delta,
    "cardinality_ntile": cardinality_ntile,
    "url_hosts": url_hosts,
    "coverage_grouping_sets": coverage_grouping_sets,
    "synthetic_sources": synthetic_sources,
    "perturbed_schemas": perturbed_schemas,
    "stream_signature": stream_signature,
    "stream_window_coverage": stream_window_coverage,
    "experiment_ga_quality": experiment_ga_quality,
    "experiment_overall_quality": experiment_overall_quality,
    "experiment_search_methods": experiment_search_methods,
    "tabu_all_suppliers": _heuristic("tabu", universe=_all_suppliers, least=1, budget=10_000_000),
    "local_all_suppliers": _heuristic("local", universe=_all_suppliers, least=1, budget=20_000),
    "anneal_all_suppliers": _heuristic("anneal", universe=_all_suppliers, least=1, budget=20_000),
    "swarm_all_suppliers": _heuristic("swarm", universe=_all_suppliers, least=1, budget=20_000),
    "greedy_all_suppliers": _heuristic("greedy", universe=_all_suppliers, least=1),
    "top_cardinality_all_suppliers": _heuristic("top_cardinality", universe=_all_suppliers, least=1),
    "tabu_constrained_all_suppliers": _heuristic("tabu", pins=("0", "1"), universe=_all_suppliers, least=1, budget=10_000_000),
    "weight_sweep_all_suppliers": weight_sweep_all_suppliers,
    "trace_all_suppliers": trace_all_suppliers,
    "gain_all_suppliers": gain_all_suppliers,
    "solution_diff_all_suppliers": solution_diff_all_suppliers,
    "wsum_all_suppliers": wsum_all_suppliers,
    "pcsa_error_all_suppliers": pcsa_error_all_suppliers,
    "data_qefs_all_suppliers": data_qefs_all("supplier"),
    "data_qefs_all_users": data_qefs_all("user"),
    "data_qefs_all_document_sources": data_qefs_all("document"),
    "experiment_weight_steering": experiment_weight_steering,
    "experiment_weight_perturbation": experiment_weight_perturbation,
    "experiment_time": experiment_time,
    "experiment_time_by_m": experiment_time_by_m,
    "experiment_tabu_variants": experiment_tabu_variants,
    "pruning_effect": pruning_effect,
    "experiment_memory": experiment_memory,
}
