"""The operators around the methods: scans, joins, aggregates, windows, sets, functions, UDFs, streams, SQL."""

from __future__ import annotations

import uuid
from functools import partial

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from simspark.operators import relational
from simspark.scratch import shared_dir
from simspark.sources import engines as S
from simspark.streaming import streams
from simspark.workloads import ORDERS_SQL, Query, doc_engines, docs_sql, fractions, order_engines, table

QUERIES: dict[str, Query] = {}
SQL: dict[str, str] = {}


def query(name: str, sql: str | None = None):
    def add(fn: Query) -> Query:
        QUERIES[name] = fn
        if sql:
            SQL[name] = sql
        return fn

    return add


def _scratch(spark: SparkSession) -> str:
    return f"{shared_dir(spark)}/{uuid.uuid4().hex}"


def on(name: str, frame: str, sql: str, *expr: str):
    """A query that is one projection over one table, from expressions of Spark SQL."""
    query(name, sql)(lambda spark, sf: table(spark, sf, frame).selectExpr(*expr))


# Scans and sinks.

query("scan_parquet_pruned", "SELECT o_orderkey, o_totalprice FROM orders WHERE o_totalprice > 400000")(lambda spark, sf: table(spark, sf, "orders").where("o_totalprice > 400000").select("o_orderkey", "o_totalprice"))


def _round_trip(spark, sf, fmt, **options):
    df = table(spark, sf, "part").select("p_partkey", "p_name", "p_size", "p_retailprice")
    path = _scratch(spark)
    df.write.format(fmt).options(**options).save(path)
    return spark.read.format(fmt).options(**options).schema(df.schema).load(path)


for _f, _o in (("json", {}), ("csv", {"header": "true"}), ("orc", {})):
    query(f"scan_{_f}_roundtrip", "SELECT p_partkey, p_name, p_size, p_retailprice FROM part")(partial(_round_trip, fmt=_f, **_o))


@query("sink_bucketed", "SELECT o_orderkey, count(*) AS n FROM orders JOIN lineitem ON l_orderkey = o_orderkey GROUP BY o_orderkey")
def sink_bucketed(spark, sf):
    """Two tables written in buckets of one key: their join needs no shuffle."""
    names = []
    for frame, key in (("orders", "o_orderkey"), ("lineitem", "l_orderkey")):
        names.append(f"bucketed_{frame}_{uuid.uuid4().hex}")
        table(spark, sf, frame).select(key).write.bucketBy(8, key).sortBy(key).option("path", _scratch(spark)).saveAsTable(names[-1])
    o, li = map(spark.table, names)
    return o.join(li.hint("merge"), F.col("o_orderkey") == F.col("l_orderkey")).groupBy("o_orderkey").agg(F.count("*").alias("n"))


@query("sink_stage_layout", ORDERS_SQL + "SELECT o_id, round(s, 9) AS score FROM p WHERE s >= 0.95")
def sink_stage_layout(spark, sf):
    """Scores laid out by page; a bound on the score prunes files by their statistics."""
    from simspark.operators.filters import prepare

    src = prepare(fractions(order_engines(spark, sf)["P"]), 1000, _scratch(spark))
    return src.df.where("score >= 0.95").select("o_id", F.round("score", 9).alias("score"))


@query("src_paged_engine", "SELECT o_orderkey AS o_id, o_totalprice AS score FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 300")
def src_paged(spark, sf):
    from simspark.sources.paged import PagedEngine

    spark.dataSource.register(PagedEngine)
    return spark.read.format("paged_engine").options(path=f"{sf}/orders.parquet", key="o_orderkey", score_column="o_totalprice", page_size="100", pages="3").load().select("o_id", "score")


# Projections and filters.

query("project_positional", "SELECT p_partkey, p_brand FROM part")(lambda spark, sf: (lambda d: d.select(relational.column_at(d, 1), relational.column_at(d, 3)))(table(spark, sf, "part")))
on("project_computed", "part", "SELECT p_partkey, round(p_retailprice * 1.1, 4) AS gross, p_size - 2 AS lo, p_size + 2 AS hi FROM part", "p_partkey", "round(p_retailprice * 1.1, 4) AS gross", "p_size - 2 AS lo", "p_size + 2 AS hi")
for _n, _w in (("filter_basic", "p_size BETWEEN 10 AND 20 AND p_brand IN ('Brand#1', 'Brand#2')"), ("filter_like", "p_name LIKE '%a%' AND NOT p_type LIKE 'X%'")):
    query(_n, f"SELECT p_partkey FROM part WHERE {_w}")(lambda spark, sf, w=_w: table(spark, sf, "part").where(w).select("p_partkey"))
query("filter_null_safe", "SELECT d.doc_id FROM documents d LEFT JOIN labels l USING (doc_id) WHERE l.quality IS NOT DISTINCT FROM NULL")(lambda spark, sf: table(spark, sf, "documents").join(table(spark, sf, "labels"), "doc_id", "left").where(F.col("quality").eqNullSafe(F.lit(None))).select("doc_id"))
query("filter_bag_exists", docs_sql() + "SELECT e.o_id FROM e JOIN h USING (o_id) WHERE e.s > 0.7 OR h.s > 0.7")(lambda spark, sf: (lambda e: _bags(e).where(F.exists("bag", lambda x: x > 0.7)).select("o_id"))(doc_engines(spark, sf)))


def _bags(e) -> DataFrame:
    from simspark.operators.algebra import join

    return join(S.rank_measure(e["E"], None, ("E",)), S.rank_measure(e["H"], None, ("H",)), "union").df


# Joins.

query("join_broadcast", "SELECT c_custkey, n_name FROM customer JOIN nation ON c_nationkey = n_nationkey")(lambda spark, sf: table(spark, sf, "customer").join(F.broadcast(table(spark, sf, "nation")), F.col("c_nationkey") == F.col("n_nationkey")).select("c_custkey", "n_name"))
_OC = "SELECT o_orderkey, c_name FROM orders JOIN customer ON o_custkey = c_custkey"
for _n, _h in (("join_sort_merge", "merge"), ("join_shuffle_hash", "shuffle_hash")):
    query(_n, _OC)(lambda spark, sf, h=_h: table(spark, sf, "orders").join(table(spark, sf, "customer").hint(h), F.col("o_custkey") == F.col("c_custkey")).select("o_orderkey", "c_name"))
query("join_theta_pairs", "SELECT a.p_partkey AS a_id, b.p_partkey AS b_id FROM part a JOIN part b ON a.p_brand = b.p_brand AND a.p_size = b.p_size AND a.p_retailprice < b.p_retailprice")(lambda spark, sf: (lambda p: p.alias("a").join(p.alias("b"), F.expr("a.p_brand = b.p_brand AND a.p_size = b.p_size AND a.p_retailprice < b.p_retailprice")).selectExpr("a.p_partkey AS a_id", "b.p_partkey AS b_id"))(table(spark, sf, "part")))


@query("join_range_interval", "SELECT s_suppkey, p_partkey FROM supplier JOIN part ON p_size - 2 <= (s_suppkey % 50) + 1 AND (s_suppkey % 50) - 1 <= p_size + 2")
def range_join(spark, sf, most=128):
    """Overlap of intervals: only distinct intervals are compared, in cells as wide as one, each pair in its first common cell.

    The keys of an interval are dealt to chunks of some ``most``.  A pair of chunks is one row until the end, and
    these are dealt evenly, so the work of a task is what it returns, however many rows have equal intervals.  A
    task holds all pairs that one such row gives, so chunks are short.
    """
    width = 5
    a = table(spark, sf, "supplier").select("s_suppkey", F.expr("s_suppkey % 50 - 1").alias("lo1"), F.expr("s_suppkey % 50 + 1").alias("hi1"))
    b = table(spark, sf, "part").select("p_partkey", F.expr("p_size - 2").alias("lo2"), F.expr("p_size + 2").alias("hi2"))
    cut = lambda d, lo, hi: d.withColumn("cell", F.explode(F.sequence(F.floor(F.col(lo) / width), F.floor(F.col(hi) / width))))

    def chunks(d: DataFrame, key: str, *of: str) -> tuple[DataFrame, DataFrame]:
        known = d.groupBy(*of).count()
        dealt = d.join(known, list(of)).groupBy(*of, F.pmod(F.xxhash64(key), F.ceil(F.col("count") / most)).alias("chunk"))
        return known.select(*of), dealt.agg(F.transform(F.collect_list(F.struct(key)), lambda x: x[key]).alias(f"{key}s")).drop("chunk")  # a null key stays

    (left, suppliers), (right, parts) = chunks(a, "s_suppkey", "lo1", "hi1"), chunks(b, "p_partkey", "lo2", "hi2")
    pairs = cut(left, "lo1", "hi1").join(cut(right, "lo2", "hi2"), "cell")
    pairs = pairs.where((F.col("lo1") <= F.col("hi2")) & (F.col("lo2") <= F.col("hi1")) & (F.col("cell") == F.floor(F.greatest("lo1", "lo2") / width)))
    units = pairs.join(suppliers, ["lo1", "hi1"]).join(parts, ["lo2", "hi2"]).select("s_suppkeys", "p_partkeys").repartition(4 * spark.sparkContext.defaultParallelism)
    return units.select("s_suppkeys", F.explode("p_partkeys").alias("p_partkey")).select(F.explode("s_suppkeys").alias("s_suppkey"), "p_partkey")


@query("join_interval_events", "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_id <> b.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 5 MINUTE")
def interval_join(spark, sf):
    e = table(spark, sf, "events").select("event_id", "user_id", "ts", F.floor(F.unix_timestamp("ts") / 300).alias("cell"))
    ahead = e.withColumn("cell", F.explode(F.array(F.col("cell"), F.col("cell") - 1)))
    return e.alias("a").join(ahead.alias("b"), ["user_id", "cell"]).where("a.event_id <> b.event_id AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 5 MINUTES").selectExpr("a.event_id AS a_id", "b.event_id AS b_id")


@query("join_asof_events", "SELECT e.event_id, e.value, p.value AS last_view FROM (SELECT * FROM events WHERE event_type <> 'view') e ASOF LEFT JOIN (SELECT user_id, ts, max(value) AS value FROM events WHERE event_type = 'view' GROUP BY 1, 2) p ON e.user_id = p.user_id AND e.ts >= p.ts")
def asof_join(spark, sf):
    """Union of both sides and a running last value: one shuffle, no pairs."""
    e = table(spark, sf, "events").select("event_id", "user_id", "ts", "value", "event_type")
    views = e.where("event_type = 'view'").groupBy("user_id", "ts").agg(F.max("value").alias("seen")).select(F.lit(None).cast("long").alias("event_id"), "user_id", "ts", F.lit(None).cast("double").alias("value"), "seen", F.lit(0).alias("side"))
    own = e.where("event_type <> 'view'").select("event_id", "user_id", "ts", "value", F.lit(None).cast("double").alias("seen"), F.lit(1).alias("side"))
    w = Window.partitionBy("user_id").orderBy("ts", "side").rowsBetween(Window.unboundedPreceding, 0)
    return views.union(own).withColumn("last_view", F.last("seen", ignorenulls=True).over(w)).where("side = 1").select("event_id", "value", "last_view")


for _n, _k in (("join_left", "left"), ("join_right", "right"), ("join_semi", "left_semi"), ("join_anti", "left_anti")):
    _s = {"left": "SELECT doc_id, quality FROM documents LEFT JOIN labels USING (doc_id)", "right": "SELECT doc_id, quality FROM documents RIGHT JOIN labels USING (doc_id)", "left_semi": "SELECT doc_id FROM documents SEMI JOIN labels USING (doc_id)", "left_anti": "SELECT doc_id FROM documents ANTI JOIN labels USING (doc_id)"}[_k]
    query(_n, _s)(lambda spark, sf, k=_k: table(spark, sf, "documents").select("doc_id").join(table(spark, sf, "labels").select("doc_id", "quality"), "doc_id", k))


_NEAR = r"""WITH d AS (SELECT doc_id, coalesce(regexp_extract_all(lower(text), '[\p{L}]+'), []) AS t FROM documents),
s AS (SELECT doc_id, list_sort(list_distinct(CASE WHEN len(t) >= 5 THEN list_transform(range(1, len(t) - 3), lambda k: array_to_string(t[k:k + 4], ' ')) ELSE [array_to_string(t, ' ')] END)) AS sh FROM d),
r AS (SELECT sh, min(doc_id) AS id, len(sh) AS n FROM s GROUP BY sh), x AS (SELECT id, n, unnest(sh) AS g FROM r),
p AS (SELECT a.id AS a_id, b.id AS b_id, a.n AS an, b.n AS bn, count(*) AS c FROM x a JOIN x b ON a.g = b.g AND a.id < b.id GROUP BY ALL)
SELECT a_id, b_id, round(c / (an + bn - c), 6) AS overlap FROM p WHERE 100 * c >= 80 * (an + bn - c) UNION ALL SELECT r.id, s.doc_id, 1.0 FROM s JOIN r ON s.sh = r.sh"""


@query("join_similarity_lsh", _NEAR)
def similarity_lsh(spark, sf):
    """All near copies: pairs of an overlap of 0.8 or more of five-word shingles, found by prefixes and lengths.

    A text stands for all that have its shingles: a row for each text with the least id of its class, and a row
    for each near pair of classes.
    """
    return near_copies(table(spark, sf, "documents").select("doc_id", S.tokens().alias("t"))).select("a_id", "b_id", "overlap")


def near_copies(docs: DataFrame, least: int = 80) -> DataFrame:
    """(a_id, b_id, overlap, a_class, b_class) of texts (doc_id, t: words) that share ``least`` percent of their shingles.

    Texts of one set of shingles are a class, named by its hash and shown by its least id.  A class gives a row
    for each text (a_class = b_class, b_id the text), and each near pair of classes one row.  Fewer words than
    five are one shingle.  Exact: two sets that share so much meet in the first |x| - ceil(least% of |x|) + 1
    shingles of any common order, here that of how many classes hold a shingle, roughly, then of its hash.
    """
    words = F.coalesce("t", F.array().cast("array<string>"))
    grams = F.transform(F.sequence(F.lit(0), F.size("t") - 5), lambda i: F.xxhash64(*[F.get(F.col("t"), i + k) for k in range(5)]))
    sh = F.array_sort(F.array_distinct(F.when(F.size("t") >= 5, grams).otherwise(F.array(F.xxhash64("t")))))
    d = docs.withColumn("t", words).select("doc_id", sh.alias("sh")).withColumn("h", F.xxhash64("sh"))
    reps = shared_table(d.groupBy("h").agg(F.min("doc_id").alias("id"), F.first("sh").alias("sh")).withColumn("n", F.size("sh").cast("long")), "classes")
    slots = 1 << 20
    # a sketch of bounded size: it sets the order only, so its errors cost time and no pair
    common = reps.select(F.explode("sh").alias("s")).groupBy(F.pmod("s", F.lit(slots)).cast("int").alias("slot")).count().toArrow()
    counts = np.zeros(slots, np.int64)
    counts[common["slot"].to_numpy()] = common["count"].to_numpy()
    order = docs.sparkSession.sparkContext.broadcast(counts)

    def prefixes(it):
        for batch in it:
            n = batch.column(1).to_numpy(zero_copy_only=False)
            flat = batch.column(2).flatten().to_numpy(zero_copy_only=False)
            at = np.repeat(np.arange(len(n)), n)
            first = np.cumsum(n) - n
            flat = flat[np.lexsort((flat, order.value[np.mod(flat, slots)], at))]
            mine = np.arange(len(flat)) - first[at] < (n - (least * n + 99) // 100 + 1)[at]
            yield pa.RecordBatch.from_arrays([batch.column(0).take(pa.array(at[mine])), pa.array(n[at[mine]]), pa.array(flat[mine])], names=["h", "n", "s"])

    keyed = shared_table(reps.select("h", "n", "sh").mapInArrow(prefixes, "h bigint, n bigint, s bigint"), "prefixes")
    keyed = keyed.join(keyed.groupBy("s").count().where("count > 1").select("s"), "s")
    pairs = keyed.alias("a").join(keyed.alias("b"), "s").where(f"a.h < b.h AND 100 * a.n >= {least} * b.n AND 100 * b.n >= {least} * a.n").selectExpr("a.h AS a_class", "b.h AS b_class").distinct()
    side = lambda x, y: reps.select(F.col("h").alias(f"{x}_class"), F.col("id").alias(f"{x}_id"), F.col("sh").alias(y))
    both = pairs.join(side("a", "x"), "a_class").join(side("b", "y"), "b_class").withColumn("both", F.size(F.array_intersect("x", "y")).cast("long"))
    both = both.withColumn("all", F.size("x") + F.size("y") - F.col("both")).where(100 * F.col("both") >= least * F.col("all"))
    turn = F.coalesce(F.col("a_id") > F.col("b_id"), F.lit(False))
    put = lambda u, v: F.when(turn, F.col(v)).otherwise(F.col(u)).alias(u)
    near = both.select(put("a_id", "b_id"), put("b_id", "a_id"), F.round(F.col("both") / F.col("all"), 6).alias("overlap"), put("a_class", "b_class"), put("b_class", "a_class"))
    own = d.select("doc_id", "h").join(reps.select("h", "id"), "h").select(F.col("id").alias("a_id"), F.col("doc_id").alias("b_id"), F.lit(1.0).alias("overlap"), F.col("h").alias("a_class"), F.col("h").alias("b_class"))
    return near.unionByName(own)


def shared_table(df: DataFrame, name: str) -> DataFrame:
    """Write once to the shared folder and read back."""
    path = f"{shared_dir(df.sparkSession)}/tables/{name}-{uuid.uuid4().hex}"
    df.write.parquet(path)
    return df.sparkSession.read.schema(df.schema).parquet(path)


# Aggregates.

query("agg_digest", "SELECT l_orderkey, count(*) AS n, round(sum(l_quantity), 4) AS total, min(l_quantity) AS least, max(l_quantity) AS most FROM lineitem GROUP BY l_orderkey")(lambda spark, sf: table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.count("*").alias("n"), F.round(F.sum("l_quantity"), 4).alias("total"), F.min("l_quantity").alias("least"), F.max("l_quantity").alias("most")))
query("agg_bags", "SELECT l_orderkey, array_to_string(list_sort(list(l_linenumber)), ',') AS bag FROM lineitem GROUP BY l_orderkey")(lambda spark, sf: table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.array_join(F.array_sort(F.collect_list("l_linenumber")).cast("array<string>"), ",").alias("bag")))
query("agg_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS n FROM lineitem GROUP BY l_returnflag")(lambda spark, sf: table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("n")))
@query("agg_approx_distinct", "SELECT l_returnflag, count(DISTINCT l_partkey) AS n, true AS near, true AS hll_near FROM lineitem GROUP BY l_returnflag")
def agg_approx_distinct(spark, sf):
    """Sketched counts of distinct keys, against the exact one: within three of their standard errors."""
    d = table(spark, sf, "lineitem").groupBy("l_returnflag").agg(F.count_distinct("l_partkey").alias("n"), F.approx_count_distinct("l_partkey", 0.05).alias("a"), F.hll_sketch_estimate(F.hll_sketch_agg("l_partkey")).alias("h"))
    near = lambda c, e: F.abs(F.col(c) - F.col("n")) <= 3 * e * F.col("n")
    return d.select("l_returnflag", "n", near("a", 0.05).alias("near"), near("h", 0.0163).alias("hll_near"))


for _n, _g in (("agg_cube", "CUBE"), ("agg_rollup", "ROLLUP")):
    query(_n, f"SELECT lang, source, count(*) AS n FROM documents GROUP BY {_g} (lang, source)")(lambda spark, sf, g=_g.lower(): getattr(table(spark, sf, "documents"), g)("lang", "source").agg(F.count("*").alias("n")))


def _sql(spark, sf, text, *names):
    for n in names:
        table(spark, sf, n).createOrReplaceTempView(n)
    return spark.sql(text)


_GS = "SELECT lang, source, count(*) AS n FROM documents GROUP BY GROUPING SETS ((lang), (source), ())"
query("agg_grouping_sets", _GS)(lambda spark, sf: _sql(spark, sf, _GS, "documents"))
query("agg_pivot_engines", docs_sql() + "SELECT e.o_id, round(e.s, 9) AS E, round(h.s, 9) AS H FROM e JOIN h USING (o_id)")(lambda spark, sf: _long(doc_engines(spark, sf)).groupBy("o_id").pivot("engine", ["E", "H"]).agg(F.round(F.first("score"), 9)))
query("unpivot_scores", docs_sql() + "SELECT o_id, 'E' AS engine, round(s, 9) AS score FROM e UNION ALL SELECT o_id, 'H', round(s, 9) FROM h")(lambda spark, sf: QUERIES["agg_pivot_engines"](spark, sf).unpivot("o_id", ["E", "H"], "engine", "score"))


def _long(e) -> DataFrame:
    return fractions(e["E"]).select("o_id", F.lit("E").alias("engine"), "score").union(fractions(e["H"]).select("o_id", F.lit("H").alias("engine"), "score"))


query("agg_percentile", "SELECT o_orderstatus, round(quantile_cont(o_totalprice, 0.5), 4) AS mid, round(quantile_cont(o_totalprice, 0.9), 4) AS high FROM orders GROUP BY o_orderstatus")(lambda spark, sf: table(spark, sf, "orders").groupBy("o_orderstatus").agg(F.round(F.percentile("o_totalprice", 0.5), 4).alias("mid"), F.round(F.percentile("o_totalprice", 0.9), 4).alias("high")))
query("agg_max_by", "SELECT source, arg_max(doc_id, n_chars * 1000000 - doc_id) AS longest FROM documents GROUP BY source")(lambda spark, sf: table(spark, sf, "documents").groupBy("source").agg(F.max_by("doc_id", F.col("n_chars") * 1000000 - F.col("doc_id")).alias("longest")))
_FC = "SELECT lang, count(*) FILTER (WHERE n_chars > 1000) AS long_texts, count(*) AS n FROM documents GROUP BY lang HAVING count(*) > 10"
query("agg_filter_clause", _FC)(lambda spark, sf: _sql(spark, sf, _FC, "documents"))


# Windows.

for _n, _f in (("win_row_number", "row_number()"), ("win_rank", "rank()"), ("win_dense_rank", "dense_rank()"), ("win_ntile", "ntile(10)"), ("win_percent_rank", "round(percent_rank() {o}, 9)")):
    _o = "OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey)"
    _call = _f.format(o=_o) if "{o}" in _f else f"{_f} {_o}"
    _text = f"SELECT o_orderkey, {_call} AS r FROM orders"
    query(_n, _text)(lambda spark, sf, t=_text: _sql(spark, sf, t, "orders"))
for _n, _x in (("win_lag_lead", "lag(value) OVER w AS before, lead(value) OVER w AS after"), ("win_first_last", "first_value(value) OVER w AS first, last_value(value) OVER (w ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING) AS last, nth_value(value, 2) OVER w AS second"), ("win_running_min", "min(value) OVER w AS low, count(*) OVER w AS seen")):
    _x = _x.replace("(w ROWS", "(PARTITION BY user_id ORDER BY ts, event_id ROWS").replace("OVER w", "OVER (PARTITION BY user_id ORDER BY ts, event_id)")
    _text = f"SELECT event_id, {_x} FROM events"
    query(_n, _text)(lambda spark, sf, t=_text: _sql(spark, sf, t, "events"))
query("win_range_frame", "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM events")(lambda spark, sf: _sql(spark, sf, "SELECT event_id, count(*) OVER (PARTITION BY user_id ORDER BY ts RANGE BETWEEN INTERVAL 1 HOUR PRECEDING AND CURRENT ROW) AS n FROM events", "events"))


# Sort, limit, top-k, sets.

query("sort_multi", "SELECT o_orderkey, o_orderstatus FROM orders ORDER BY o_orderstatus, o_totalprice DESC, o_orderkey")(lambda spark, sf: table(spark, sf, "orders").orderBy("o_orderstatus", F.desc("o_totalprice"), "o_orderkey").select("o_orderkey", "o_orderstatus"))
query("limit_offset", "SELECT o_orderkey FROM orders ORDER BY o_orderkey LIMIT 20 OFFSET 30")(lambda spark, sf: table(spark, sf, "orders").orderBy("o_orderkey").offset(30).limit(20).select("o_orderkey"))
query("topk_global", "SELECT o_orderkey, o_totalprice FROM orders ORDER BY o_totalprice DESC, o_orderkey LIMIT 25")(lambda spark, sf: relational.top_n(table(spark, sf, "orders").select("o_orderkey", "o_totalprice"), 25, "o_totalprice"))
query("topk_per_group", "SELECT o_orderstatus, o_orderkey, o_totalprice FROM orders QUALIFY row_number() OVER (PARTITION BY o_orderstatus ORDER BY o_totalprice DESC, o_orderkey) <= 5")(lambda spark, sf: relational.top_n(table(spark, sf, "orders").select("o_orderstatus", "o_orderkey", "o_totalprice"), 5, "o_totalprice", "o_orderstatus"))
for _n, _k in (("set_union", "UNION"), ("set_union_all", "UNION ALL"), ("set_intersect", "INTERSECT"), ("set_except", "EXCEPT")):
    _text = f"SELECT o_custkey AS k FROM orders WHERE o_totalprice > 300000 {_k} SELECT o_custkey AS k FROM orders WHERE o_orderstatus = 'F'"
    query(_n, _text)(lambda spark, sf, t=_text: _sql(spark, sf, t, "orders"))


# Functions.

on("fn_string", "part", "SELECT p_partkey, upper(p_name) AS up, length(p_name) AS n, levenshtein(p_name, 'Part 10') AS d, substr(p_type, 1, 3) AS head, replace(p_brand, '#', '-') AS b, concat_ws('/', p_brand, p_type) AS joined FROM part", "p_partkey", "upper(p_name) AS up", "length(p_name) AS n", "levenshtein(p_name, 'Part 10') AS d", "substr(p_type, 1, 3) AS head", "replace(p_brand, '#', '-') AS b", "concat_ws('/', p_brand, p_type) AS joined")
query("fn_html_fields", r"SELECT page_id, regexp_extract(html, '<title>([^<]*)</title>', 1) AS title, regexp_extract(html, '<h1>([^<]*)</h1>', 1) AS h1, regexp_extract(url, '^[a-z]+://([^/:?#]+)', 1) AS host FROM pages")(lambda spark, sf: table(spark, sf, "pages").select("page_id", F.regexp_extract("html", r"<title>([^<]*)</title>", 1).alias("title"), F.regexp_extract("html", r"<h1>([^<]*)</h1>", 1).alias("h1"), F.coalesce(F.regexp_extract("url", r"^[a-z]+://([^/:?#]+)", 1), F.lit("")).alias("host")))
on("fn_date", "orders", "SELECT o_orderkey, date_trunc('month', o_orderdate)::DATE AS month, date_diff('day', CAST(o_orderdate AS DATE), DATE '1998-06-01') AS age, year(o_orderdate) AS y FROM orders", "o_orderkey", "CAST(date_trunc('month', o_orderdate) AS DATE) AS month", "CAST(datediff(DATE '1998-06-01', o_orderdate) AS BIGINT) AS age", "CAST(year(o_orderdate) AS BIGINT) AS y")
on("fn_math", "lineitem", "SELECT l_orderkey, l_linenumber, round(ln(l_quantity), 6) AS a, round(pow(l_discount, 2), 6) AS b, round(sqrt(l_extendedprice), 6) AS c, greatest(l_discount, l_tax) AS d, floor(l_extendedprice)::BIGINT AS e FROM lineitem", "l_orderkey", "l_linenumber", "round(ln(l_quantity), 6) AS a", "round(pow(l_discount, 2), 6) AS b", "round(sqrt(l_extendedprice), 6) AS c", "greatest(l_discount, l_tax) AS d", "floor(l_extendedprice) AS e")
query("fn_array_labels", "SELECT doc_id, array_to_string(list_sort(list_distinct([lang, source])), ',') AS both, list_contains([lang], 'en') AS en FROM documents")(lambda spark, sf: table(spark, sf, "documents").select("doc_id", F.array_join(F.array_sort(F.array_union(F.array("lang"), F.array("source"))), ",").alias("both"), F.array_contains(F.array("lang"), "en").alias("en")))
query("fn_array_vector", "SELECT vec_id, round(list_sum(list_transform(embedding::DOUBLE[], lambda x: x * x)), 6) AS norm, round(list_max(embedding)::DOUBLE, 6) AS top FROM embeddings")(lambda spark, sf: table(spark, sf, "embeddings").select("vec_id", F.round(F.aggregate(F.transform(F.col("embedding").cast("array<double>"), lambda x: x * x), F.lit(0.0), lambda a, x: a + x), 6).alias("norm"), F.round(F.array_max("embedding").cast("double"), 6).alias("top")))
query("fn_map_props", "SELECT p_partkey, p_size - 2 AS lo, p_size + 2 AS hi, 2 AS n FROM part")(lambda spark, sf: table(spark, sf, "part").withColumn("m", F.create_map(F.lit("lo"), F.col("p_size") - 2, F.lit("hi"), F.col("p_size") + 2)).select("p_partkey", F.element_at("m", "lo").alias("lo"), F.element_at("m", "hi").alias("hi"), F.size(F.map_keys("m")).alias("n")))
query("fn_json", "SELECT event_id, json_extract_string(props, '$.k') AS k FROM events")(lambda spark, sf: table(spark, sf, "events").select("event_id", F.get_json_object("props", "$.k").alias("k")))
on("fn_conditional", "labels", "SELECT doc_id, CASE WHEN quality = 1 THEN 'good' ELSE 'bad' END AS q, coalesce(nullif(toxic, 0), -1) AS t FROM labels", "doc_id", "CASE WHEN quality = 1 THEN 'good' ELSE 'bad' END AS q", "coalesce(nullif(toxic, 0), -1) AS t")
query("fn_hash", "SELECT doc_id, md5(text) AS m, sha256(text) AS s FROM documents")(lambda spark, sf: table(spark, sf, "documents").select("doc_id", F.md5("text").alias("m"), F.sha2("text", 256).alias("s")))


# Streams; their batch twins are the oracle.

def _events(spark, sf):
    return streams.source(spark, f"{sf}/events.parquet")


query("stream_source", "SELECT event_id, value FROM events")(lambda spark, sf: streams.drain(_events(spark, sf).select("event_id", "value")))
_TUMBLE = "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2"
query("win_tumbling", _TUMBLE)(lambda spark, sf: streams.tumbling(table(spark, sf, "events")))
query("stream_tumbling", _TUMBLE)(lambda spark, sf: streams.drain(streams.tumbling(_events(spark, sf)), "complete"))
query("win_sliding", "SELECT start, count(*) AS n, round(max(value), 6) AS best FROM (SELECT unnest([date_trunc('day', ts), date_trunc('day', ts) - INTERVAL 1 DAY]) AS start, value FROM events) GROUP BY start")(lambda spark, sf: streams.sliding(table(spark, sf, "events")))
query("win_session", "SELECT user_id, min(ts) AS start, count(*) AS n FROM (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS s FROM (SELECT *, CASE WHEN lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) IS NULL OR ts >= lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) + INTERVAL 1 HOUR THEN 1 ELSE 0 END AS new FROM events)) GROUP BY user_id, s")(lambda spark, sf: streams.sessions(table(spark, sf, "events")))
query("stream_watermark", _TUMBLE + " HAVING date_trunc('day', ts) + INTERVAL 1 DAY <= (SELECT max(ts) - INTERVAL 2 HOUR FROM events)")(lambda spark, sf: streams.drain(streams.tumbling(_events(spark, sf).withColumn("ts", F.col("ts").cast("timestamp")).withWatermark("ts", "2 hours"))))


query("stream_memory_sink", "SELECT event_type, count(*) AS n FROM events GROUP BY event_type")(lambda spark, sf: streams.in_memory(_events(spark, sf).groupBy("event_type").agg(F.count("*").alias("n"))))


@query("stream_deduplicated", "SELECT event_id, value FROM events")
def stream_deduplicated(spark, sf):
    """Events that are delivered twice count once."""
    e = _events(spark, sf).select("event_id", "value", F.col("ts").cast("timestamp").alias("ts"))
    return streams.drain(streams.once(e.union(e), "event_id").select("event_id", "value"))


@query("stream_topn", "SELECT CAST(user_id AS VARCHAR) AS q_id, event_id AS o_id, value AS score FROM events QUALIFY row_number() OVER (PARTITION BY user_id ORDER BY value DESC, event_id) <= 3")
def stream_topn(spark, sf):
    """The three best events of each user, kept across micro-batches."""
    keep = streams.RunningTop(spark, 3, "user_id", "event_id", "value")
    streams.drain_batches(_events(spark, sf), keep)
    return keep.result()


@query("stream_merge", "SELECT CAST(user_id AS VARCHAR) AS q_id, date_diff('day', DATE '1970-01-01', CAST(ts AS DATE)) AS o_id, event_type AS tau, count(*) AS n, round(sum(value), 4) AS total FROM events GROUP BY 1, 2, 3")
def stream_merge(spark, sf):
    """Scores of a user, day and type united into bags, batch by batch."""
    m = _events(spark, sf).select(F.col("user_id").cast("string").alias("q_id"), F.datediff("ts", F.lit("1970-01-01")).cast("long").alias("o_id"), F.array("event_type").alias("tau"), F.array("value").alias("bag"))
    keep = streams.RunningMerge(spark)
    streams.drain_batches(m, keep)
    return keep.result().select("q_id", "o_id", F.array_join("tau", ",").alias("tau"), F.size("bag").cast("long").alias("n"), F.round(F.aggregate("bag", F.lit(0.0), lambda s, x: s + x), 4).alias("total"))


query("stream_static_join", "SELECT event_id, c_name FROM events JOIN customer ON user_id = c_custkey")(lambda spark, sf: streams.drain(_events(spark, sf).join(table(spark, sf, "customer"), F.col("user_id") == F.col("c_custkey")).select("event_id", "c_name")))


@query("stream_stream_join", "SELECT a.event_id AS a_id, b.event_id AS b_id FROM events a JOIN events b ON a.user_id = b.user_id AND a.event_type = 'view' AND b.event_type = 'click' AND b.ts BETWEEN a.ts AND a.ts + INTERVAL 10 MINUTE")
def stream_stream(spark, sf):
    e = _events(spark, sf).withColumn("ts", F.col("ts").cast("timestamp"))
    a = e.where("event_type = 'view'").withWatermark("ts", "1 hour").selectExpr("event_id AS a_id", "user_id AS u1", "ts AS t1")
    b = e.where("event_type = 'click'").withWatermark("ts", "1 hour").selectExpr("event_id AS b_id", "user_id AS u2", "ts AS t2")
    return streams.drain(a.join(b, F.expr("u1 = u2 AND t2 BETWEEN t1 AND t1 + INTERVAL 10 MINUTES")).select("a_id", "b_id"))


# Foreign functions.

_UDF = "SELECT p_partkey AS o_id, round(100.0 / (1 + abs(p_size - 25)), 6) AS score FROM part"


@query("udf_scalar", _UDF)
def udf_scalar(spark, sf):
    near = F.udf(lambda x: 100.0 / (1 + abs(x - 25)), "double", useArrow=True)
    return table(spark, sf, "part").select(F.col("p_partkey").alias("o_id"), F.round(near("p_size"), 6).alias("score"))


def _near(x):
    return 100.0 / (1 + (x - 25).abs())


@query("udf_pandas", _UDF)
def udf_pandas(spark, sf):
    def near(x: "pd.Series") -> "pd.Series":  # noqa: F821
        return _near(x)

    import pandas as pd

    near.__annotations__ = {"x": pd.Series, "return": pd.Series}
    return S.udf_engine(table(spark, sf, "part"), "p_partkey", "p_size", near).scores().select("o_id", "score")


@query("udaf_bag", "SELECT l_orderkey, round(max(l_quantity) - min(l_quantity), 6) AS spread FROM lineitem GROUP BY l_orderkey")
def udaf_bag(spark, sf):
    import pandas as pd

    def spread(x: pd.Series) -> float:
        return float(x.max() - x.min())

    spread.__annotations__ = {"x": pd.Series, "return": float}
    return table(spark, sf, "lineitem").groupBy("l_orderkey").agg(F.round(F.pandas_udf(spread, "double")("l_quantity"), 6).alias("spread"))


@query("udtf_rank", docs_sql() + "SELECT o_id, score, row_number() OVER (ORDER BY score DESC, o_id) AS rank FROM (SELECT o_id, round(s, 6) AS score FROM h) ORDER BY score DESC, o_id LIMIT 10")
def udtf_rank(spark, sf):
    """A ranked engine as a table function, called from SQL over a table argument."""
    from pyspark.sql.functions import udtf

    @udtf(returnType="o_id: bigint, score: double, rank: bigint")
    class RankEngine:
        def __init__(self):
            self.best: list = []

        def eval(self, row, n: int):
            import heapq

            self.n = n
            entry = (row["s"], -row["o_id"])
            (heapq.heappush if len(self.best) < n else heapq.heappushpop)(self.best, entry)

        def terminate(self):
            for k, (s, o) in enumerate(sorted(self.best, reverse=True), 1):
                yield -o, s, k

    spark.udtf.register("rank_engine", RankEngine)
    fractions(doc_engines(spark, sf)["H"]).select("o_id", F.round("score", 6).alias("s")).createOrReplaceTempView("h_scores")
    return spark.sql("SELECT * FROM rank_engine(TABLE(SELECT o_id, s FROM h_scores ORDER BY s DESC, o_id LIMIT 10) WITH SINGLE PARTITION, 10)")


# SQL over registered scores.

def _views(spark, sf) -> None:
    for k, e in doc_engines(spark, sf).items():
        fractions(e).createOrReplaceTempView(f"sim_{k.lower()}")


query("sql_q1", docs_sql() + "SELECT x.o_id, round((x.s + y.s) / 2, 9) AS score FROM e x JOIN (SELECT * FROM i ORDER BY s DESC, o_id LIMIT 60) y USING (o_id) ORDER BY score DESC, o_id LIMIT 5")(lambda spark, sf: _views(spark, sf) or spark.sql("SELECT o_id, round((e.score + i.score) / 2, 9) AS score FROM sim_e e JOIN (SELECT * FROM sim_i ORDER BY score DESC, o_id LIMIT 60) i USING (o_id) ORDER BY score DESC, o_id LIMIT :n", {"n": 5}))
query("sql_q2", docs_sql() + "SELECT e.o_id, round(least(e.s, i.s), 9) AS score FROM e JOIN i USING (o_id) WHERE least(e.s, i.s) >= 0.6")(lambda spark, sf: _views(spark, sf) or spark.sql("SELECT o_id, round(least(e.score, i.score), 9) AS score FROM sim_e e JOIN sim_i i USING (o_id) WHERE e.score >= :lb AND i.score >= :lb", {"lb": 0.6}))
query("sql_q3", docs_sql() + "SELECT o_id, round(CASE WHEN count(*) = 2 THEN sum(s) / 2 ELSE max(s) / 2 END, 9) AS score FROM ((SELECT * FROM e ORDER BY s DESC, o_id LIMIT 20) UNION ALL (SELECT * FROM h ORDER BY s DESC, o_id LIMIT 20)) GROUP BY o_id")(lambda spark, sf: _views(spark, sf) or spark.sql("WITH a AS (SELECT * FROM sim_e ORDER BY score DESC, o_id LIMIT 20), b AS (SELECT * FROM sim_h ORDER BY score DESC, o_id LIMIT 20) SELECT o_id, round(sum(score) / 2, 9) AS score FROM (SELECT * FROM a UNION ALL SELECT * FROM b) GROUP BY o_id"))
_SUB = "SELECT o_orderkey FROM orders o WHERE o_totalprice > (SELECT avg(o_totalprice) FROM orders) AND EXISTS (SELECT 1 FROM lineitem l WHERE l.l_orderkey = o.o_orderkey AND l.l_quantity > 45) AND o_custkey IN (SELECT c_custkey FROM customer WHERE c_acctbal > 0)"
query("sql_subqueries", _SUB)(lambda spark, sf: _sql(spark, sf, _SUB, "orders", "lineitem", "customer"))


@query("sample_stats", "SELECT o_orderstatus, count(*) AS n, true AS near FROM orders GROUP BY o_orderstatus")
def sample_stats(spark, sf):
    """A tenth of the rows by chance: the share of each group is within six standard errors."""
    d = table(spark, sf, "orders")
    some = d.sample(0.1, seed=3).groupBy("o_orderstatus").agg(F.count("*").alias("k"))
    whole = d.groupBy("o_orderstatus").agg(F.count("*").alias("n"))
    return whole.join(some, "o_orderstatus", "left").select("o_orderstatus", "n", (F.abs(F.coalesce("k", F.lit(0)) - 0.1 * F.col("n")) <= 6 * F.sqrt(0.09 * F.col("n"))).alias("near"))

