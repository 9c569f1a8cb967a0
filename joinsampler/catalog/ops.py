"""Operators around the methods: scans, joins, aggregates, windows, set operations and scalar functions."""

from __future__ import annotations

from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.scratch import new_path
from ..operators.primitives import distributed_rank, prefix_sum
from ..relation import Relation
from ..sources.tables import load
from ..workloads import instance
from .methods import J
from .registry import Registry

q = Registry()
L = lambda c: F.col(c).cast("long")


# scans, sources and sinks --------------------------------------------------------------------------------------
@q("SELECT l_orderkey, l_quantity FROM lineitem WHERE l_quantity > 49 AND l_returnflag = 'R'")
def scan_parquet_pruned(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").filter("l_quantity > 49 and l_returnflag = 'R'").select("l_orderkey", "l_quantity")


def _roundtrip(kind: str, **options):
    def run(spark, sf_dir):
        df = load(spark, sf_dir, "customer").select("c_custkey", "c_name", "c_nationkey", "c_mktsegment")
        path = new_path(spark, kind)
        df.write.options(**options).format(kind).save(path)
        return spark.read.options(**options).schema(df.schema).format(kind).load(path)

    return run


for _kind, _opt in (("csv", {"header": "true"}), ("json", {}), ("orc", {})):
    q("SELECT c_custkey, c_name, c_nationkey, c_mktsegment FROM customer", f"scan_{_kind}_roundtrip")(_roundtrip(_kind, **_opt))


@q("SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def sink_partitioned_roundtrip(spark, sf_dir):
    path = new_path(spark, "partitioned")
    load(spark, sf_dir, "events").select("event_id", "event_type").repartition("event_type").write.partitionBy("event_type").option("compression", "zstd").option("maxRecordsPerFile", 5000).parquet(path)
    return spark.read.parquet(path).groupBy("event_type").agg(F.count(F.lit(1)).alias("n"))


@q(f"SELECT count(*) AS n, CAST(200 AS BIGINT) AS draws, CAST(0 AS BIGINT) AS outside FROM {J['w4']} WHERE event_type = 'click'")
def sampled_view_filter(spark, sf_dir):
    """Samples as a view: the condition is given when it is made, SQL reads the draws."""
    from ..sources.sampled import register_sampled_view

    inst = instance(spark, sf_dir, "w4")
    view = register_sampled_view(spark, "sampled_w4", inst, ["et"], {"et": "click"}, 200, 3)
    n = int(view["size"])
    draws, bad = spark.sql("SELECT count(*), count(*) FILTER (WHERE et <> 'click') FROM sampled_w4").first()
    return spark.createDataFrame([(n, draws, bad)], "n long, draws long, outside long")


@q("""SELECT r_name AS region, count(*) AS results, true AS share_fits FROM customer JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey GROUP BY 1""")
def sql_view_sample(spark, sf_dir):
    """A SQL aggregate over a sampled view, held against the exact shares."""
    from ..relation import JoinInstance
    from ..sources.sampled import register_sampled_view

    tables = {"CU": ("customer", {"c_custkey": "ck", "c_nationkey": "nk"}), "NA": ("nation", {"n_nationkey": "nk", "n_regionkey": "rk"}), "RE": ("region", {"r_regionkey": "rk", "r_name": "region"})}
    inst = JoinInstance({e: Relation.of(load(spark, sf_dir, t), c, key=True) for e, (t, c) in tables.items()})
    size = register_sampled_view(spark, "sampled_regions", inst, [], {}, 3000, 5)["size"]
    exact = inst.full_join().groupBy("region").agg(F.count(F.lit(1)).alias("results"))
    drawn = spark.sql("SELECT region, count(*) AS draws FROM sampled_regions GROUP BY region")
    p = F.col("results") / F.lit(size)
    fits = F.abs(F.coalesce("draws", F.lit(0)) / 3000 - p) <= 5 * F.sqrt(p * (1 - p) / 3000) + 1e-9
    return exact.join(drawn, "region", "left").select("region", "results", fits.alias("share_fits"))


# projections, predicates ---------------------------------------------------------------------------------------
@q("SELECT DISTINCT l_orderkey AS ok, l_partkey AS pk FROM lineitem")
def relation_set_projection(spark, sf_dir):
    return Relation.of(load(spark, sf_dir, "lineitem"), {"l_orderkey": "ok", "l_partkey": "pk"}).df


@q("SELECT l_orderkey AS ok, l_partkey AS pk, count(*) AS mult FROM lineitem GROUP BY ALL")
def relation_bag_projection(spark, sf_dir):
    return Relation.of(load(spark, sf_dir, "lineitem"), {"l_orderkey": "ok", "l_partkey": "pk"}, "bag").df.withColumnRenamed("_mult", "mult")


@q(f"SELECT l_orderkey AS ok, l_partkey AS pk, o_custkey AS ck FROM {J['w1']} WHERE c_mktsegment = 'BUILDING' AND o_orderpriority = '1-URGENT' AND l_returnflag = 'R'")
def conj_filter_exact(spark, sf_dir):
    return instance(spark, sf_dir, "w1").select({"seg": "BUILDING", "op": "1-URGENT", "rf": "R"}).full_join().select("ok", "pk", "ck")


@q(f"SELECT l_returnflag AS rf, count(*) AS n FROM {J['w1']} WHERE c_mktsegment = 'BUILDING' OR o_orderpriority = '1-URGENT' OR l_returnflag = 'R' GROUP BY 1")
def dnf_filter_exact(spark, sf_dir):
    from ..condition import Dnf

    dnf = Dnf.from_predicate("seg = 'BUILDING' OR op = '1-URGENT' OR rf = 'R'")
    return instance(spark, sf_dir, "w1").full_join().filter(dnf.column()).groupBy("rf").agg(F.count(F.lit(1)).alias("n"))


@q("SELECT count(*) AS n FROM customer a JOIN supplier b ON nullif(c_nationkey, 3) IS NOT DISTINCT FROM nullif(s_nationkey, 3)")
def pred_null_safe(spark, sf_dir):
    a = load(spark, sf_dir, "customer").select(F.nullif("c_nationkey", F.lit(3)).alias("x"))
    b = load(spark, sf_dir, "supplier").select(F.nullif("s_nationkey", F.lit(3)).alias("y"))
    return a.join(b, F.col("x").eqNullSafe(F.col("y"))).agg(F.count(F.lit(1)).alias("n"))


@q("SELECT o_orderkey, o_custkey FROM orders WHERE o_totalprice BETWEEN 1000 AND 20000 AND o_orderpriority LIKE '1%'")
def prefilter_range(spark, sf_dir):
    return load(spark, sf_dir, "orders").filter(F.col("o_totalprice").between(1000, 20000) & F.col("o_orderpriority").like("1%")).select("o_orderkey", "o_custkey")


@q("SELECT p_partkey, CASE WHEN p_size < 10 THEN 'small' WHEN p_size < 30 THEN 'medium' ELSE 'large' END AS class, coalesce(nullif(p_size, 1), -1) AS size_or, TRY_CAST(p_brand AS INTEGER) AS brand_number FROM part")
def scalar_conditional(spark, sf_dir):
    size = F.col("p_size")
    kind = F.when(size < 10, "small").when(size < 30, "medium").otherwise("large")
    return load(spark, sf_dir, "part").select("p_partkey", kind.alias("class"), F.coalesce(F.nullif("p_size", F.lit(1)), F.lit(-1)).alias("size_or"), F.col("p_brand").try_cast("int").alias("brand_number"))


# joins -----------------------------------------------------------------------------------------------------------
def _full(name: str, cols: dict[str, str]):
    def run(spark, sf_dir):
        return instance(spark, sf_dir, name).full_join().groupBy(*cols).agg(F.count(F.lit(1)).alias("results"))

    q(f"SELECT {', '.join(f'{c} AS {a}' for a, c in cols.items())}, count(*) AS results FROM {J[name]} GROUP BY ALL", f"join_full_{name}")(run)


for _n, _c in {
    "w1": {"seg": "c_mktsegment", "rf": "l_returnflag"}, "w2": {"n": "c_nationkey"}, "w3": {"pk": "pk"}, "w4": {"et": "event_type", "op": "o_orderpriority"}, "w5": {"lang": "lang", "ql": "quality"},
    "w6": {"lang1": "a.lang", "lang2": "b.lang"}, "w7": {"r1": "a.role", "r2": "b.role"}, "w8": {"lb": "a.label"}, "w10": {"br": "p_brand", "crn": "r_name"},
}.items():
    _full(_n, _c)


def _hinted(hint: str):
    def run(spark, sf_dir):
        o, c = load(spark, sf_dir, "orders"), load(spark, sf_dir, "customer")
        return o.join(c.hint(hint), o.o_custkey == c.c_custkey).groupBy("c_mktsegment").agg(F.count(F.lit(1)).alias("n"))

    return run


for _h in ("broadcast", "merge", "shuffle_hash"):
    q("SELECT c_mktsegment, count(*) AS n FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1", f"join_hint_{_h}")(_hinted(_h))


@q("SELECT count(*) AS n FROM nation a JOIN region b ON a.n_regionkey < b.r_regionkey")
def join_hint_nested_loop(spark, sf_dir):
    a, b = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    return a.join(b.hint("shuffle_replicate_nl"), a.n_regionkey < b.r_regionkey).agg(F.count(F.lit(1)).alias("n"))


@q("SELECT k, count(o_orderkey) AS n FROM (VALUES (7), (8), (-1)) t(k) LEFT JOIN orders ON o_custkey = k GROUP BY 1")
def join_left_nil(spark, sf_dir):
    req, o = spark.createDataFrame([(7,), (8,), (-1,)], "k int"), load(spark, sf_dir, "orders")
    return req.join(o, F.col("k") == o.o_custkey, "left").groupBy("k").agg(F.count("o_orderkey").alias("n"))


@q("SELECT count(*) AS rows, count(user_id) AS with_user, count(c_custkey) AS with_customer FROM (SELECT DISTINCT user_id FROM events) e FULL JOIN customer ON user_id = c_custkey")
def join_full_outer(spark, sf_dir):
    e, c = load(spark, sf_dir, "events").select("user_id").distinct(), load(spark, sf_dir, "customer")
    return e.join(c, e.user_id == c.c_custkey, "full").agg(F.count(F.lit(1)).alias("rows"), F.count("user_id").alias("with_user"), F.count("c_custkey").alias("with_customer"))


@q("SELECT o_orderkey FROM orders WHERE EXISTS (SELECT 1 FROM events WHERE user_id = o_custkey)")
def semi_reduce_w4(spark, sf_dir):
    o, e = load(spark, sf_dir, "orders"), load(spark, sf_dir, "events").select("user_id")
    return o.join(e, o.o_custkey == e.user_id, "left_semi").select("o_orderkey")


@q("SELECT o_orderkey FROM orders WHERE NOT EXISTS (SELECT 1 FROM events WHERE user_id = o_custkey)")
def anti_dangling_w4(spark, sf_dir):
    o, e = load(spark, sf_dir, "orders"), load(spark, sf_dir, "events").select("user_id")
    return o.join(e, o.o_custkey == e.user_id, "left_anti").select("o_orderkey")


@q("SELECT count(*) AS n FROM nation CROSS JOIN region")
def cross_component(spark, sf_dir):
    from ..operators.weights import join_size
    from ..relation import JoinInstance

    inst = JoinInstance({"N": Relation.of(load(spark, sf_dir, "nation"), {"n_nationkey": "nk"}, key=True), "R": Relation.of(load(spark, sf_dir, "region"), {"r_regionkey": "rk"}, key=True)})
    return join_size(inst).select(L("join_size").alias("n"))


@q("""WITH c AS (SELECT p_partkey, CAST(coalesce(sum(p_size) OVER (ORDER BY p_partkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS lo, p_size AS w FROM part)
SELECT r, p_partkey FROM (SELECT CAST(range * 97 AS BIGINT) AS r FROM range(200)) JOIN c ON lo <= r AND r < lo + w""")
def range_locate(spark, sf_dir):
    c = prefix_sum(load(spark, sf_dir, "part").select("p_partkey", L("p_size").alias("w")), ["p_partkey"], "w", "lo")
    width = 512  # ranks and cumulative weights meet by range number, then exactly
    c = c.withColumn("b", F.explode(F.sequence(F.floor(F.col("lo") / width).cast("long"), F.floor((F.col("lo") + F.col("w") - 1) / width).cast("long"))))
    r = spark.range(200).select((F.col("id") * 97).alias("r")).withColumn("b", F.floor(F.col("r") / width).cast("long"))
    return r.join(c, "b").filter((F.col("lo") <= F.col("r")) & (F.col("r") < F.col("lo") + F.col("w"))).select("r", "p_partkey")


@q("SELECT CAST(user_id AS BIGINT) AS user_id, event_id, (SELECT max(b.event_id) FROM events b WHERE b.user_id = a.user_id AND b.event_type = 'purchase' AND b.ts < a.ts AND b.ts = (SELECT max(c.ts) FROM events c WHERE c.user_id = a.user_id AND c.event_type = 'purchase' AND c.ts < a.ts)) AS last_purchase FROM events a WHERE event_type = 'click'")
def asof_events(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("user_id", "ts", "event_id", "event_type")
    before = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, -1)
    e = e.withColumn("ts", F.unix_micros(F.col("ts").cast("timestamp")))
    last = F.max(F.when(F.col("event_type") == "purchase", F.struct("ts", "event_id"))).over(before)
    return e.withColumn("p", last).filter("event_type = 'click'").select("user_id", "event_id", F.col("p.event_id").alias("last_purchase"))


@q("SELECT a.event_id AS a, count(*) AS n FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts >= a.ts AND b.ts < a.ts + INTERVAL 1 DAY AND b.event_id <> a.event_id WHERE a.event_type = 'error' GROUP BY 1")
def interval_events(spark, sf_dir):
    e = load(spark, sf_dir, "events").select("event_id", "user_id", "event_type", F.unix_micros(F.col("ts").cast("timestamp")).alias("t"))
    day = 86_400_000_000
    a = e.filter("event_type = 'error'").select(F.col("event_id").alias("a"), "user_id", F.col("t").alias("ta"), F.explode(F.array(F.floor(F.col("t") / day), F.floor(F.col("t") / day) + 1)).alias("bin"))
    b = e.select(F.col("event_id").alias("b"), "user_id", F.col("t").alias("tb"), F.floor(F.col("t") / day).alias("bin"))
    return a.join(b, ["user_id", "bin"]).filter(f"tb >= ta and tb < ta + {day} and b <> a").groupBy("a").agg(F.count(F.lit(1)).alias("n"))


@q("SELECT count(*) AS n FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey AND s_nationkey = c_nationkey")
def cyclic_plain_count(spark, sf_dir):
    return instance(spark, sf_dir, "w9").full_join().agg(F.count(F.lit(1)).alias("n"))


@q("SELECT label AS lb, count(*) * count(*) AS n FROM embeddings GROUP BY 1")
def self_join_size(spark, sf_dir):
    from ..operators.index import all_sizes, build_index

    return all_sizes(build_index(instance(spark, sf_dir, "w8"), ["lb"])).select("lb", L("total").alias("n"))


@q("SELECT n_nationkey, d AS draw FROM nation, LATERAL (SELECT unnest(range(0, n_nationkey % 4)) AS d)")
def lateral_draws(spark, sf_dir):
    from ..operators.sample import explode_draws

    req = load(spark, sf_dir, "nation").select("n_nationkey", (L("n_nationkey") % 4).alias("k"))
    return explode_draws(req).select("n_nationkey", "draw")


# aggregates ------------------------------------------------------------------------------------------------------
@q("SELECT o_orderpriority AS op, count(DISTINCT o_custkey) AS customers, count(*) AS n FROM orders GROUP BY 1")
def agg_distinct(spark, sf_dir):
    return load(spark, sf_dir, "orders").groupBy(F.col("o_orderpriority").alias("op")).agg(F.countDistinct("o_custkey").alias("customers"), F.count(F.lit(1)).alias("n"))


@q("SELECT l_returnflag AS rf, count(*) FILTER (WHERE l_quantity > 25) AS big, round(sum(CASE WHEN l_linestatus = 'O' THEN l_quantity ELSE 0 END), 2) AS open_qty FROM lineitem GROUP BY 1")
def agg_conditional(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    return li.groupBy(F.col("l_returnflag").alias("rf")).agg(F.count_if(F.col("l_quantity") > 25).alias("big"), F.round(F.sum(F.when(F.col("l_linestatus") == "O", F.col("l_quantity")).otherwise(0.0)), 2).alias("open_qty"))


@q("SELECT true AS distinct_close, true AS median_close, true AS sketch_close, count(DISTINCT l_partkey) AS exact FROM lineitem")
def agg_approx_distinct(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem")
    r = li.agg(F.approx_count_distinct("l_partkey", 0.02).alias("a"), F.countDistinct("l_partkey").alias("e"), F.percentile_approx("l_quantity", 0.5, 10_000).alias("m"), F.percentile("l_quantity", 0.5).alias("p"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey", 14)).alias("h"))
    return r.select((F.abs(F.col("a") - F.col("e")) <= 0.1 * F.col("e")).alias("distinct_close"), (F.abs(F.col("m") - F.col("p")) <= 1).alias("median_close"), (F.abs(F.col("h") - F.col("e")) <= 0.1 * F.col("e")).alias("sketch_close"), F.col("e").alias("exact"))


@q("SELECT l_returnflag AS rf, l_linestatus AS ls, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS g FROM lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")
def agg_grouping_sets(spark, sf_dir):
    load(spark, sf_dir, "lineitem").createOrReplaceTempView("v_lineitem")
    return spark.sql("SELECT l_returnflag AS rf, l_linestatus AS ls, count(*) AS n, grouping_id(l_returnflag, l_linestatus) AS g FROM v_lineitem GROUP BY GROUPING SETS ((l_returnflag, l_linestatus), (l_returnflag), ())")


@q("SELECT l_returnflag AS rf, l_linestatus AS ls, count(*) AS n FROM lineitem GROUP BY CUBE (l_returnflag, l_linestatus)")
def agg_cube(spark, sf_dir):
    return load(spark, sf_dir, "lineitem").cube(F.col("l_returnflag").alias("rf"), F.col("l_linestatus").alias("ls")).agg(F.count(F.lit(1)).alias("n"))


@q("SELECT lang, source AS src, count(*) AS n FROM documents GROUP BY ROLLUP (lang, source)")
def agg_rollup(spark, sf_dir):
    return load(spark, sf_dir, "documents").rollup("lang", F.col("source").alias("src")).agg(F.count(F.lit(1)).alias("n"))


@q("SELECT r_name, array_to_string(list_sort(list(n_name)), ',') AS nations FROM nation JOIN region ON n_regionkey = r_regionkey GROUP BY 1")
def agg_collect(spark, sf_dir):
    n, r = load(spark, sf_dir, "nation"), load(spark, sf_dir, "region")
    return n.join(F.broadcast(r), n.n_regionkey == r.r_regionkey).groupBy("r_name").agg(F.array_join(F.array_sort(F.collect_list("n_name")), ",").alias("nations"))


@q("SELECT o_orderstatus AS os, round(avg(o_totalprice), 2) AS mean, round(stddev_samp(o_totalprice), 2) AS sd, round(corr(o_totalprice, o_custkey), 6) AS r FROM orders GROUP BY 1")
def agg_stats(spark, sf_dir):
    return load(spark, sf_dir, "orders").groupBy(F.col("o_orderstatus").alias("os")).agg(F.round(F.avg("o_totalprice"), 2).alias("mean"), F.round(F.stddev_samp("o_totalprice"), 2).alias("sd"), F.round(F.corr("o_totalprice", "o_custkey"), 6).alias("r"))


@q("SELECT o_orderpriority AS op, count(*) FILTER (WHERE o_orderstatus = 'F') AS F, count(*) FILTER (WHERE o_orderstatus = 'O') AS O FROM orders GROUP BY 1")
def agg_pivot(spark, sf_dir):
    return load(spark, sf_dir, "orders").groupBy(F.col("o_orderpriority").alias("op")).pivot("o_orderstatus", ["F", "O"]).count().na.fill(0)


# windows, order, limits -------------------------------------------------------------------------------------------
@q("SELECT l_orderkey AS ok, l_partkey AS pk, CAST(row_number() OVER (PARTITION BY l_orderkey ORDER BY l_partkey) - 1 AS BIGINT) AS bucket FROM (SELECT DISTINCT l_orderkey, l_partkey FROM lineitem)")
def alias_unit_buckets(spark, sf_dir):
    from ..operators.alias import build_alias

    li = load(spark, sf_dir, "lineitem").select(F.col("l_orderkey").alias("ok"), F.col("l_partkey").alias("pk")).distinct().withColumn("w", F.lit(1))
    return build_alias(li, ["ok"], ["pk"])[0].select("ok", F.col("_own.pk").alias("pk"), F.col("_bucket").alias("bucket"))


@q("SELECT c_custkey AS ck, CAST(coalesce(sum(w) OVER (PARTITION BY c_nationkey ORDER BY c_custkey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING), 0) AS BIGINT) AS cum FROM customer JOIN (SELECT o_custkey, count(*) AS w FROM orders GROUP BY 1) ON c_custkey = o_custkey")
def cumulative_weights(spark, sf_dir):
    o = load(spark, sf_dir, "orders").groupBy(F.col("o_custkey").alias("ck")).agg(F.count(F.lit(1)).alias("w"))
    c = load(spark, sf_dir, "customer").select(F.col("c_custkey").alias("ck"), "c_nationkey").join(o, "ck")
    run = Window.partitionBy("c_nationkey").orderBy("ck").rowsBetween(Window.unboundedPreceding, -1)
    return c.select("ck", F.coalesce(F.sum("w").over(run), F.lit(0)).alias("cum"))


@q("SELECT p_partkey, rank() OVER w AS r, dense_rank() OVER w AS d, round(percent_rank() OVER w, 6) AS p, round(cume_dist() OVER w, 6) AS c, ntile(4) OVER (PARTITION BY p_brand ORDER BY p_size, p_partkey) AS t FROM part WINDOW w AS (PARTITION BY p_brand ORDER BY p_size)")
def win_ranking(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy("p_size")
    return load(spark, sf_dir, "part").select("p_partkey", F.rank().over(w).alias("r"), F.dense_rank().over(w).alias("d"), F.round(F.percent_rank().over(w), 6).alias("p"), F.round(F.cume_dist().over(w), 6).alias("c"), F.ntile(4).over(Window.partitionBy("p_brand").orderBy("p_size", "p_partkey")).alias("t"))


@q("SELECT event_id, lag(event_id) OVER w AS before, lead(event_id) OVER w AS after, first_value(event_id) OVER w AS first, nth_value(event_id, 2) OVER w AS second FROM events WINDOW w AS (PARTITION BY user_id ORDER BY ts, event_id)")
def win_analytic(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id")
    return load(spark, sf_dir, "events").select("event_id", F.lag("event_id").over(w).alias("before"), F.lead("event_id").over(w).alias("after"), F.first("event_id").over(w).alias("first"), F.nth_value("event_id", 2).over(w).alias("second"))


@q("SELECT p_partkey, count(*) OVER (PARTITION BY p_brand ORDER BY p_size RANGE BETWEEN 5 PRECEDING AND 5 FOLLOWING) AS near FROM part")
def win_range_frame(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.count(F.lit(1)).over(Window.partitionBy("p_brand").orderBy("p_size").rangeBetween(-5, 5)).alias("near"))


@q("SELECT event_id, round(avg(value) OVER (PARTITION BY user_id ORDER BY ts, event_id ROWS BETWEEN 2 PRECEDING AND CURRENT ROW), 6) AS moving FROM events")
def win_rows_frame(spark, sf_dir):
    w = Window.partitionBy("user_id").orderBy("ts", "event_id").rowsBetween(-2, 0)
    return load(spark, sf_dir, "events").select("event_id", F.round(F.avg("value").over(w), 6).alias("moving"))


@q("SELECT o_orderkey, CAST(row_number() OVER (ORDER BY o_custkey, o_orderkey) AS BIGINT) AS rank FROM orders")
def distributed_rank_orders(spark, sf_dir):
    return distributed_rank(load(spark, sf_dir, "orders").select("o_custkey", "o_orderkey"), ["o_custkey", "o_orderkey"]).select("o_orderkey", "rank")


@q("SELECT p_brand, p_partkey FROM (SELECT p_brand, p_partkey, row_number() OVER (PARTITION BY p_brand ORDER BY p_retailprice DESC, p_partkey) AS k FROM part) WHERE k <= 3")
def topk_group(spark, sf_dir):
    w = Window.partitionBy("p_brand").orderBy(F.desc("p_retailprice"), "p_partkey")
    return load(spark, sf_dir, "part").withColumn("k", F.row_number().over(w)).filter("k <= 3").select("p_brand", "p_partkey")


@q("SELECT o_orderkey FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 20")
def topk_global(spark, sf_dir):
    return load(spark, sf_dir, "orders").orderBy(F.desc("o_totalprice"), "o_orderkey").limit(20).select("o_orderkey")


@q("SELECT c_custkey FROM customer ORDER BY c_custkey LIMIT 10 OFFSET 25")
def limit_offset(spark, sf_dir):
    return load(spark, sf_dir, "customer").orderBy("c_custkey").offset(25).limit(10).select("c_custkey")


# set operations ---------------------------------------------------------------------------------------------------
def _two(spark, sf_dir):
    return load(spark, sf_dir, "events").select(F.col("user_id").alias("x")), load(spark, sf_dir, "orders").select(F.col("o_custkey").alias("x"))


_A, _B = "SELECT user_id AS x FROM events", "SELECT o_custkey AS x FROM orders"
q(f"{_A} UNION {_B}", "set_union")(lambda s, d: (lambda a, b: a.union(b).distinct())(*_two(s, d)))
q(f"SELECT x, count(*) AS n FROM ({_A} UNION ALL {_B}) GROUP BY 1", "set_union_all")(lambda s, d: (lambda a, b: a.unionByName(b).groupBy("x").agg(F.count(F.lit(1)).alias("n")))(*_two(s, d)))
q(f"{_A} INTERSECT {_B}", "set_intersect")(lambda s, d: (lambda a, b: a.intersect(b))(*_two(s, d)))
q(f"{_A} INTERSECT ALL {_B}", "set_intersect_all")(lambda s, d: (lambda a, b: a.intersectAll(b))(*_two(s, d)))
q(f"{_B} EXCEPT {_A}", "set_except")(lambda s, d: (lambda a, b: b.subtract(a))(*_two(s, d)))
q(f"{_B} EXCEPT ALL {_A}", "set_except_all")(lambda s, d: (lambda a, b: b.exceptAll(a))(*_two(s, d)))


@q("SELECT owners, count(*) AS elements FROM (SELECT l_partkey, count(DISTINCT l_suppkey) AS owners FROM lineitem WHERE l_suppkey < 8 GROUP BY 1) GROUP BY 1")
def union_degree_hist(spark, sf_dir):
    li = load(spark, sf_dir, "lineitem").filter("l_suppkey < 8")
    return li.groupBy("l_partkey").agg(F.countDistinct("l_suppkey").alias("owners")).groupBy("owners").agg(F.count(F.lit(1)).alias("elements"))


# scalar functions -------------------------------------------------------------------------------------------------
@q("SELECT page_id, regexp_extract(url, '^[a-z]+://([^/?#]+)', 1) AS host, lower(substring(url, 1, 5)) AS head, len(string_split(url, '/')) AS parts, md5(concat_ws('|', page_id, url)) AS h FROM pages")
def fn_string(spark, sf_dir):
    return load(spark, sf_dir, "pages").select("page_id", F.regexp_extract("url", "^[a-z]+://([^/?#]+)", 1).alias("host"), F.lower(F.substring("url", 1, 5)).alias("head"), F.size(F.split("url", "/")).alias("parts"), F.md5(F.concat_ws("|", F.col("page_id").cast("string"), "url")).alias("h"))


@q("SELECT l_orderkey, l_partkey, l_suppkey, year(l_shipdate) AS y, CAST(date_trunc('month', l_shipdate) AS DATE) AS m, date_diff('day', DATE '1992-01-01', CAST(l_shipdate AS DATE)) AS days, CAST(CAST(l_shipdate AS DATE) + 30 AS DATE) AS due FROM lineitem")
def fn_date(spark, sf_dir):
    d = F.col("l_shipdate")
    return load(spark, sf_dir, "lineitem").select("l_orderkey", "l_partkey", "l_suppkey", F.year(d).alias("y"), F.date_trunc("month", d).cast("date").alias("m"), F.datediff(d.cast("date"), F.lit("1992-01-01").cast("date")).alias("days"), F.date_add(d.cast("date"), 30).alias("due"))


@q("SELECT p_partkey, CAST(floor(p_retailprice / 7) AS BIGINT) AS f, p_size % 7 AS r, greatest(p_size, 25) AS g, CAST(CAST(p_size AS DECIMAL(18,2)) * CAST(1.25 AS DECIMAL(4,2)) AS DECIMAL(24,4)) AS d, round(sqrt(p_size), 6) AS s FROM part")
def fn_math(spark, sf_dir):
    return load(spark, sf_dir, "part").select("p_partkey", F.floor(F.col("p_retailprice") / 7).alias("f"), F.pmod("p_size", F.lit(7)).alias("r"), F.greatest("p_size", F.lit(25)).alias("g"), F.expr("cast(cast(p_size as decimal(18,2)) * cast(1.25 as decimal(4,2)) as decimal(24,4))").alias("d"), F.round(F.sqrt("p_size"), 6).alias("s"))


@q("SELECT vec_id, CAST(len(list_filter(embedding, lambda x: x > 0)) AS INTEGER) AS positive, list_contains(embedding, embedding[1]) AS has_first, CAST(len(embedding) AS INTEGER) AS n FROM embeddings")
def fn_array(spark, sf_dir):
    return load(spark, sf_dir, "embeddings").select("vec_id", F.size(F.filter("embedding", lambda x: x > 0)).alias("positive"), F.array_contains("embedding", F.col("embedding")[0]).alias("has_first"), F.size("embedding").alias("n"))


@q("SELECT n_nationkey, n_name AS k1, n_regionkey AS v2, 2 AS entries FROM nation")
def fn_map_struct(spark, sf_dir):
    n = load(spark, sf_dir, "nation").select("n_nationkey", F.map_from_arrays(F.array(F.lit("a"), F.lit("b")), F.array("n_name", F.col("n_regionkey").cast("string"))).alias("m"), F.struct("n_name", "n_regionkey").alias("s"))
    return n.select("n_nationkey", F.col("m")["a"].alias("k1"), F.col("s.n_regionkey").alias("v2"), F.size(F.map_entries("m")).alias("entries"))


@q("SELECT event_id, CAST(json_extract(props, '$.k') AS INTEGER) AS k FROM events")
def fn_json(spark, sf_dir):
    return load(spark, sf_dir, "events").select("event_id", F.from_json("props", "k int")["k"].alias("k"))


@q("SELECT o_orderkey, CAST('0x' || substr(md5('5|' || o_orderkey || '|bucket'), 1, 15) AS BIGINT) AS h FROM orders")
def fn_hash_portable(spark, sf_dir):
    from ..functions.rng import random60

    return load(spark, sf_dir, "orders").select("o_orderkey", random60(5, F.col("o_orderkey"), "bucket", backend="portable").alias("h"))


@q("""WITH x AS (SELECT vec_id, label, unnest(embedding) AS c, unnest(range(len(embedding))) AS i FROM embeddings), m AS (SELECT label, i, avg(CAST(c AS DOUBLE)) AS a FROM x GROUP BY 1, 2)
SELECT vec_id, round(sum(CAST(c AS DOUBLE) * a), 4) AS dot FROM x JOIN m USING (label, i) GROUP BY 1""")
def fn_vector_centroid(spark, sf_dir):
    """The inner product of every vector with the mean vector of its label."""
    e = load(spark, sf_dir, "embeddings").select("vec_id", "label", F.col("embedding").cast("array<double>").alias("e"))
    mean = e.select("label", F.posexplode("e").alias("i", "c")).groupBy("label", "i").agg(F.avg("c").alias("a"))
    mean = mean.groupBy("label").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "a"))), lambda s: s["a"]).alias("m"))
    dot = F.aggregate(F.zip_with("e", "m", lambda x, y: x * y), F.lit(0.0), lambda s, x: s + x)
    return e.join(mean, "label").select("vec_id", F.round(dot, 4).alias("dot"))


@q("SELECT o_orderkey, CAST((CAST(CAST('0x' || substr(md5('4|' || o_orderkey), 1, 15) AS BIGINT) AS HUGEINT) * 1000003) // 1152921504606846976 AS BIGINT) AS draw FROM orders")
def fn_sql_uniform_below(spark, sf_dir):
    """The random numbers of the samplers as SQL functions."""
    from ..functions.rng import register_sql

    register_sql(spark)
    load(spark, sf_dir, "orders").createOrReplaceTempView("v_orders_draw")
    return spark.sql("SELECT o_orderkey, uniform_below(portable60('4|' || o_orderkey), 1000003) AS draw FROM v_orders_draw")
