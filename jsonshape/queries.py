"""Driver queries of the schema-discovery engine: each method, measure and workload, over whole tables."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from jsonshape import schema
from jsonshape.config import BICLUSTER, FULL, KEY_MERGE
from jsonshape.functions import paths, shred
from jsonshape.operators import baselines, bicluster, detect, entities, features, measures, relops, synth, typebag, validate
from jsonshape.plans import discover as plan
from jsonshape.plans import experiments, workloads

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}


def _register(name: str, f: Query) -> None:
    QUERIES[name] = f


def _bag(spark: SparkSession, d: str, w: str) -> DataFrame:
    return plan.bag_of(workloads.WORKLOADS[w](spark, d))


def _r(name: str):  # noqa: ANN202
    return F.round(name, 6).alias(name)


def kind_counts(w: str) -> Query:
    return lambda s, d: typebag.rows(_bag(s, d, w)).groupBy("kind").agg(F.sum("n").cast("long").alias("n"))


def node_count(w: str) -> Query:
    return lambda s, d: typebag.rows(_bag(s, d, w)).groupBy(paths.text_col(F.col("path")).alias("path"), "kind").agg(F.sum("n").cast("long").alias("n"))


def distinct_types(w: str) -> Query:
    return lambda s, d: baselines.exact_types(_bag(s, d, w))


def exact_entropy(w: str) -> Query:
    return lambda s, d: _bag(s, d, w).agg(F.round(F.log2(F.count("*").cast("double")), 6).alias("entropy"))


def key_merge_nodes(w: str) -> Query:
    return lambda s, d: synth.schema_nodes(baselines.key_merge(_bag(s, d, w))).select(F.col("entity_path").alias("path"), "kind", "required", F.col("n_present").alias("n"))


def container_entropy(w: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        out = detect.concrete_stats(typebag.rows(_bag(s, d, w)))
        return out.select(F.col("container").alias("path"), "kind", F.col("n").cast("long").alias("n"), F.col("n_keys").cast("long").alias("n_keys"), _r("entropy"))

    return run


def collections(w: str, **cfg: object) -> Query:
    return lambda s, d: plan.decide(_bag(s, d, w), FULL.but(**cfg)).frame(s).select("path", "kind", "n", "n_keys", _r("entropy"), "dissimilar", "is_collection")


def feature_vectors(w: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        bag = _bag(s, d, w)
        vecs = features.vectors(features.instances(typebag.rows(bag), plan.decide(bag).rules, FULL.but(entity_scope="root")))
        return vecs.select(F.array_join("fv", ",").alias("fv"), F.col("n").cast("long").alias("n"))

    return run


def _vectors(s: SparkSession, d: str, w: str) -> DataFrame:
    bag = _bag(s, d, w)
    inst = features.instances(typebag.rows(bag), plan.decide(bag).rules, FULL.but(entity_scope="root"))
    return typebag.scratch(features.vectors(inst), "vectors")


def bicluster_seeds(w: str) -> Query:
    """The distributed form: inclusion-maximal vectors by anti-join."""
    return lambda s, d: bicluster.maximal(_vectors(s, d, w)).select(F.array_join("fv", ",").alias("seed"))


def bicluster_assign(w: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        vecs = _vectors(s, d, w)
        return entities.assign(vecs, entities.partition(vecs, BICLUSTER)).groupBy("entity").agg(F.count("*").alias("n_vectors"), F.sum("n").cast("long").alias("n"))

    return run


def entity_truth(w: str, partition: str) -> Query:
    """truth, its entities, the most truths that one of them holds, and records: how entities and true record types meet."""

    def run(s: SparkSession, d: str) -> DataFrame:
        df = workloads.WORKLOADS[w](s, d)
        _, judged = plan.discover_and_check(df, cfg=FULL.but(partition=partition), keep=["truth"])
        cells = judged.groupBy("truth", "entity").agg(F.count("*").alias("n"), F.sum(F.col("admitted").cast("long")).alias("n_admitted"))
        cells = cells.withColumn("mates", F.count("*").over(Window.partitionBy("entity")))
        return cells.groupBy("truth").agg(F.count("entity").alias("n_entities"), F.max("mates").alias("n_truths"), F.sum("n").alias("n"), F.sum("n_admitted").alias("n_admitted"))

    return run


def schema_nodes(w: str, **cfg: object) -> Query:
    return lambda s, d: synth.schema_nodes(plan.from_bag(_bag(s, d, w), FULL.but(**cfg)).nodes)


def recall(algorithm: str, w: str, fraction: float, trial: int = 1) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        bag = experiments.trial_bag(s, d, w, trial)
        train, test = experiments.pooled(bag.where(F.col("b") < round(1000 * fraction))), experiments.pooled(bag.where("b >= 900"))
        value = experiments.recall(typebag.scratch(train, "train"), typebag.scratch(test, "test"), algorithm)
        return s.createDataFrame([(round(value, 6),)], "recall double")

    return run


def schema_entropy(w: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        bag = _bag(s, d, w)
        rows = [(name, round(schema.entropy(plan.from_bag(bag, cfg).schema), 6)) for name, cfg in (("key_merge", KEY_MERGE), ("cover_merge", FULL))]
        return s.createDataFrame(rows, "algorithm string, entropy double")

    return run


def entity_count(w: str) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        bag = _bag(s, d, w)
        rules = plan.decide(bag)
        rows = [(a, schema.entity_count(plan.from_bag(bag, cfg, rules).schema)) for a, cfg in (("bicluster", BICLUSTER), ("cover_merge", FULL))]
        return s.createDataFrame([*rows, ("exact_types", bag.count())], "algorithm string, entities long")

    return run


def entity_scopes(s: SparkSession, d: str) -> DataFrame:
    """scope, option, entities of the event stream under each reading of where entities are looked for."""
    bag = _bag(s, d, "W2")
    rules, rows = plan.decide(bag), []
    for option in ("collections", "root", "every_tuple"):
        found = plan.from_bag(bag, FULL.but(entity_scope=option), rules)
        rows += [(scope, option, len(x.entities)) for scope, x in found.scopes.items()]
    return s.createDataFrame(rows, "scope string, option string, entities int")


def dense_vectors(s: SparkSession, d: str) -> DataFrame:
    """bits, n: the dense encoding of the optional-field workload."""
    return features.dense(_vectors(s, d, "W9b")).select(F.col("bits").cast("string").alias("bits"), F.col("n").cast("long").alias("n"))


def validate_examples(s: SparkSession, d: str) -> DataFrame:
    """The worked example: key merge admits the two invalid records, full discovery does not."""
    train = workloads.login_serve(s)
    every = s.createDataFrame([(i, j) for i, j in enumerate([*workloads.LOGIN_SERVE, *workloads.INVALID])], "id long, json string")
    full = validate.check(every, plan.discover(train).schema).select("id", F.col("admitted").alias("cover_merge"))
    merged = validate.check_native(every, plan.discover(train, cfg=KEY_MERGE).schema).select("id", F.col("admitted").alias("key_merge"))
    return full.join(merged, "id")


def jaccard_example(s: SparkSession, d: str) -> DataFrame:
    """a, b, jaccard of the field sets of each two record types of the event stream: size misleads it."""
    docs, _ = typebag.parse(workloads.event_stream(s, d), keep=["truth"])
    fields = shred.nodes(docs).select("truth", F.explode("nodes").alias("x")).where("size(x.path) > 0").select("truth", paths.text_col(F.col("x.path")).alias("k")).distinct()
    sets = typebag.scratch(fields.groupBy("truth").agg(F.collect_list("k").alias("k")), "sets")  # a row per record type
    pairs = sets.select(F.col("truth").alias("a"), F.col("k").alias("x")).join(sets.select(F.col("truth").alias("b"), F.col("k").alias("y")), F.col("a") < F.col("b"))
    return pairs.select("a", "b", F.round(F.size(F.array_intersect("x", "y")) / F.size(F.array_union("x", "y")), 6).alias("jaccard"))


def record_need(s: SparkSession, d: str) -> DataFrame:
    """Records until one with all optional fields of the optional-field workload is expected, or seen with even chance, if
    the fields are independent."""
    rows = typebag.rows(_bag(s, d, "W9b")).groupBy(paths.text_col(F.col("path")).alias("path")).agg(F.sum("n").cast("long").alias("n")).collect()  # a row per field
    total = next((r.n for r in rows if r.path == "$"), 0)
    if not total:
        return s.createDataFrame([], "options long, expected double, even_chance double")
    shares = [r.n / total for r in rows if r.n < total]
    return s.createDataFrame([(len(shares), round(measures.joint_record_need(shares), 3), round(measures.joint_record_need(shares, 0.5), 0))], "options long, expected double, even_chance double")


def cover_example(s: SparkSession, d: str) -> DataFrame:
    """The worked example of cover merge, each order holding one of its four key sets: entities, their clusters and records."""
    sets = F.array(*[F.lit(x) for x in ("ABE", "BCE", "CDE", "BD")])
    mine = F.get(sets, F.pmod(F.col("o_orderkey"), F.lit(4)).cast("int"))
    fields = F.transform(F.filter(F.split(mine, ""), lambda k: k != ""), lambda k: F.struct(k, F.lit(1)))
    orders = _table(s, d, "orders").select(F.col("o_orderkey").alias("id"), F.to_json(F.map_from_entries(fields)).alias("json"))
    bag = plan.bag_of(orders)
    inst = features.instances(typebag.rows(bag), [], FULL.but(entity_scope="root"))
    vecs = typebag.scratch(features.vectors(inst), "vectors")
    scopes = entities.partition(vecs, FULL)
    n = entities.assign(vecs, scopes).groupBy("entity").agg(F.sum("n").cast("long").alias("n"))
    found = entities.frame(scopes, s).select("entity", F.replace(F.array_join("keys", ""), F.lit("$."), F.lit("")).alias("keys"), "n_clusters")
    return found.join(n, "entity").select("entity", "keys", "n_clusters", "n")


def reject_counts(s: SparkSession, d: str) -> DataFrame:
    _, rejects = typebag.parse(workloads.dirty(s, d))
    return rejects.groupBy("reason").agg(F.count("*").alias("n"))


def rejection_reasons(w: str, fraction: float) -> Query:
    def run(s: SparkSession, d: str) -> DataFrame:
        bag = experiments.trial_bag(s, d, w, 1)
        train = typebag.scratch(experiments.pooled(bag.where(F.col("b") < round(1000 * fraction))), "train")
        return measures.rejection_reasons(plan.verdicts(experiments.pooled(bag), plan.from_bag(train, KEY_MERGE)))

    return run


def drift_daily(s: SparkSession, d: str) -> DataFrame:
    """The first block's schema watches the whole stream."""
    from jsonshape.streaming import stream

    df = workloads.protocol_revisions(s, d)
    ts = s.read.parquet(f"{d}/events.parquet").select(F.col("event_id").alias("id"), F.col("ts").cast("timestamp").alias("ts"))
    first = plan.discover(df.where("truth = '0'"))
    out = stream.watch(df.join(ts, "id"), first.schema)
    return out.select(F.date_format("start", "yyyy-MM-dd").alias("day"), "n", "rejected")


def stream_key_merge(s: SparkSession, d: str) -> DataFrame:
    """The node table a stream builds by merging its batches."""
    import uuid

    from jsonshape.streaming import stream

    base = f"{typebag.shared_dir(s)}/stream-{uuid.uuid4().hex}"
    src = stream.source(s, f"{d}/events.parquet").select(F.col("event_id").alias("id"), F.col("props").alias("json"))
    q = stream.key_merge_stream(src, 1, f"{base}/nodes", checkpoint=f"{base}/state")
    q.awaitTermination()
    last = q.lastProgress["batchId"] if q.lastProgress else 0
    nodes = s.read.parquet(f"{base}/nodes/batch={last}")
    return synth.schema_nodes(nodes).select(F.col("entity_path").alias("path"), "kind", "required", F.col("n_present").alias("n"))


def platform_schema(s: SparkSession, d: str) -> DataFrame:
    return s.createDataFrame([(baselines.spark_inferred(workloads.event_stream(s, d)),)], "inferred string")


def types_by_shredder(s: SparkSession, d: str) -> DataFrame:
    """Both shredders agree: types seen by one only."""
    df = workloads.event_stream(s, d)
    arrow = typebag.collapse(shred.nodes_arrow(df)).select("type_key", F.col("n").alias("a"))
    both = _bag(s, d, "W2").select("type_key", F.col("n").alias("b")).join(arrow, "type_key", "full")
    return both.agg(F.count("*").alias("n_types"), F.count_if(~F.col("a").eqNullSafe(F.col("b"))).alias("n_differ"))


def first_types(s: SparkSession, d: str) -> DataFrame:
    """New types per day, and so far."""
    df = workloads.protocol_revisions(s, d)
    day = s.read.parquet(f"{d}/events.parquet").select(F.col("event_id").alias("id"), F.date_format("ts", "yyyy-MM-dd").alias("day"))
    docs, _ = typebag.parse(df)
    keyed = shred.nodes(docs).select("id", shred.type_key(F.col("nodes")).alias("type_key")).join(day, "id")
    return relops.running_new(keyed.select("type_key", "day"), "type_key", "day")


for _w in ("W1", "W1b", "W2", "W5", "W7", "W13", "W15"):
    _register(f"kind_counts_{_w}", kind_counts(_w))
for _w in ("W2", "W7"):
    _register(f"node_count_{_w}", node_count(_w))
for _w in ("W1", "W2", "W7", "W9b", "W13"):
    _register(f"distinct_types_{_w}", distinct_types(_w))
for _w in ("W2", "W9b", "W13"):
    _register(f"exact_entropy_{_w}", exact_entropy(_w))
for _w in ("W1", "W2", "W3", "W5", "W7", "W9b", "W13", "W15"):
    _register(f"key_merge_nodes_{_w}", key_merge_nodes(_w))
for _w in ("W2", "W2n", "W3", "W3k", "W4", "W5", "W7", "W13", "W15"):
    _register(f"key_entropy_{_w}", container_entropy(_w))
for _w in ("W2n", "W3", "W3k", "W5"):
    _register(f"collections_{_w}", collections(_w))
for _w in ("W2", "W4", "W4b", "W7", "W7b", "W8", "W10", "W11", "W12", "W15"):
    _register(f"collections_{_w}", collections(_w))
# W6 has an always-empty alternative: by the strict rule it keeps the array a tuple
_register("collections_W6", collections("W6", similarity="empty_agrees"))
_register("collections_W6_strict", collections("W6"))
_register("collections_W12_empty_agrees", collections("W12", similarity="empty_agrees"))
_register("collections_W12_kind_entropy", collections("W12", type_rule="kind_entropy"))
_register("collections_W3_off", collections("W3", objects="tuple"))
for _w in ("W2", "W9b"):
    _register(f"feature_vectors_{_w}", feature_vectors(_w))
    _register(f"bicluster_seeds_{_w}", bicluster_seeds(_w))
for _w in ("W2", "W8", "W9"):
    _register(f"bicluster_assign_{_w}", bicluster_assign(_w))
for _w in ("W2", "W8"):
    _register(f"cover_merge_{_w}", entity_truth(_w, "cover_merge"))
    _register(f"single_{_w}", entity_truth(_w, "single"))
for _w in ("W3", "W5", "W7"):
    _register(f"schema_nodes_{_w}", schema_nodes(_w))
_register("schema_nodes_W6", schema_nodes("W6", similarity="empty_agrees"))
for _f in (0.01, 0.1):
    for _a in ("key_merge", "cover_merge", "exact_types"):
        _register(f"recall_{_a}_W3k_{round(100 * _f)}", recall(_a, "W3k", _f))
_register("recall_cover_merge_W5_1", recall("cover_merge", "W5", 0.01))
_register("recall_key_merge_W5_1", recall("key_merge", "W5", 0.01))
_register("schema_entropy_W3", schema_entropy("W3"))
_register("schema_entropy_W8", schema_entropy("W8"))
_register("entity_count_W8", entity_count("W8"))
_register("entity_count_W9", entity_count("W9"))
_register("sym_diff_W8", lambda s, d: experiments.clustering(s, d, "W8"))
_register("sym_diff_W2", lambda s, d: experiments.clustering(s, d, "W2"))
_register("experiment_recall_entropy", lambda s, d: experiments.tables(s, d, ("W9b",), (0.1, 0.9), (1, 2)))
_register("edits_W3k_W9b", lambda s, d: experiments.edits_needed(s, d, ("W3k", "W9b")))
_register("iterative_W9b", lambda s, d: experiments.iterative(s, d, "W9b"))
_register("sampled_detection_W5", lambda s, d: experiments.sampled_detection(s, d, "W5"))
_register("thresholds", lambda s, d: experiments.thresholds(s, d, ("W3", "W5", "W15")))
_register("feature_memory", lambda s, d: experiments.feature_memory(s, d, ("W3", "W5", "W8")))
_register("runtime_W2", lambda s, d: experiments.runtime(s, d, "W2", (0.5, 1.0)).select("workload", "algorithm", "fraction", "records", "admitted"))
for _f in (entity_scopes, dense_vectors, validate_examples, jaccard_example, record_need, cover_example, reject_counts, drift_daily, stream_key_merge, platform_schema, types_by_shredder, first_types):
    _register(_f.__name__, _f)
_register("rejection_reasons_W3k", rejection_reasons("W3k", 0.1))


def _table(s: SparkSession, d: str, name: str) -> DataFrame:
    return s.read.parquet(f"{d}/{name}.parquet")


_register("rel_top_k", lambda s, d: relops.top_k(_table(s, d, "orders").select("o_custkey", "o_orderkey", "o_totalprice"), ["o_custkey"], [F.desc("o_totalprice"), "o_orderkey"], 3))
_register("rel_rollup", lambda s, d: relops.rollup_counts(_table(s, d, "orders"), "o_orderstatus", "o_orderpriority").select("o_orderstatus", "o_orderpriority", "n", F.col("level").cast("long").alias("level")))
_register("rel_cube", lambda s, d: relops.cube_counts(_table(s, d, "lineitem"), "l_returnflag", "l_linestatus").select("l_returnflag", "l_linestatus", "n", F.col("level").cast("long").alias("level")))
_register("rel_pivot", lambda s, d: relops.pivot_counts(_table(s, d, "events"), "user_id", "event_type", ["click", "error"]).na.fill(0))
_register("rel_semi", lambda s, d: _table(s, d, "orders").join(_table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_semi").groupBy("o_orderstatus").agg(F.count("*").alias("n")))
_register("rel_anti", lambda s, d: _table(s, d, "orders").join(_table(s, d, "lineitem"), F.col("o_orderkey") == F.col("l_orderkey"), "left_anti").groupBy("o_orderstatus").agg(F.count("*").alias("n")))
_register("rel_intersect", lambda s, d: _table(s, d, "lineitem").select(F.col("l_suppkey").alias("k")).intersect(_table(s, d, "part").select(F.col("p_partkey").alias("k"))))


def _intervals(s: SparkSession, d: str) -> DataFrame:
    spans = _table(s, d, "supplier").select("s_suppkey", (F.col("s_suppkey") * 20).alias("lo"), (F.col("s_suppkey") * 20 + 15).alias("hi"))
    return relops.interval_join(_table(s, d, "part").select("p_partkey"), spans, "p_partkey", "lo", "hi", 100).select("p_partkey", "s_suppkey")


def _containment(s: SparkSession, d: str) -> DataFrame:
    sets = _table(s, d, "lineitem").groupBy("l_orderkey").agg(F.collect_set("l_suppkey").alias("items"))
    small = sets.where(F.size("items") <= 2).select(F.col("l_orderkey").alias("k"), "items")
    return relops.containment_join(small, sets.select(F.col("l_orderkey").alias("k"), "items"), "k", "items").groupBy("a_key").agg(F.count("*").alias("n"))


_register("rel_interval_join", _intervals)
_register("rel_containment_join", _containment)



def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Key-space, entities and synthesis on the event stream: the flat schema."""
    return schema_nodes("W2")(spark, sf_dir)
