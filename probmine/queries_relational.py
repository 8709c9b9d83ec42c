"""Queries of the relational operators around the miners: scans, joins, aggregation, windows, sets, UDFs, batch twins of streams."""

from __future__ import annotations

import uuid

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from . import oracle_sql as sql
from .functions import udfs
from .operators import emission, grouping, support
from .plans.shared import folder, stored
from .queries_mining import _PATHS, _encoded, _main, _minsup, mined
from .registry import query
from .sources import model, readers, workloads
from .sources.workloads import table, view
from .streaming import windows as streams

_C = sql.with_cells("cust_brand")
_U = sql.with_cells("user_evt")


def _frequent(spark, d, name="cust_brand"):
    cells = view(spark, d, name)
    return cells, stored(grouping.rank_items(support.frequent_items(support.singleton_expsup(cells), _minsup(name).resolve(cells))), "frequent")


# scans, sources, sinks
query("scan_cells", f"{_C} SELECT tid, item, p FROM cells")(_main)


@query("scan_date_range", f"WITH cells AS ({sql._grouped('o_custkey', 'p_brand', sql._P16, f'''(SELECT * FROM {sql._LINES} WHERE o_orderdate >= TIMESTAMP '1997-01-01' AND o_orderdate < TIMESTAMP '1998-01-01') {sql._PART}''')}) SELECT tid, item, p FROM cells")
def scan_date_range(spark, d):
    orders = table(spark, d, "orders").where("o_orderdate >= timestamp'1997-01-01' and o_orderdate < timestamp'1998-01-01'").select("o_orderkey", "o_custkey")
    lines = table(spark, d, "lineitem").join(orders, F.col("l_orderkey") == F.col("o_orderkey"))
    lines = lines.join(table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return workloads._cells(lines, F.col("o_custkey"), F.col("p_brand"), workloads.sixteenths(workloads._line_key()))


query("json_props_reader", "SELECT event_id, CAST(json_extract_string(props, '$.k') AS BIGINT) AS k FROM events")(lambda s, d: table(s, d, "events").select("event_id", F.get_json_object("props", "$.k").cast("bigint").alias("k")))


@query("pattern_sink_roundtrip", sql.over_patterns("doc_word", "SELECT items_key, k, expsup FROM pat WHERE k = 2"))
def pattern_sink_roundtrip(spark, d):
    path = f"{folder(spark)}/probmine/sink-{uuid.uuid4().hex}"
    readers.write_patterns(mined(spark, d, "doc_word"), path)
    return spark.read.parquet(path).where("k = 2").select("items_key", F.col("k").cast("int").alias("k"), "expsup")


@query("text_basket_roundtrip", f"{_U} SELECT item, sum(p) AS expsup FROM cells GROUP BY item")
def text_basket_roundtrip(spark, d):
    path = f"{folder(spark)}/probmine/baskets-{uuid.uuid4().hex}"
    cells = view(spark, d, "user_evt")
    readers.write_basket_text(cells.withColumn("item", F.translate("item", " ", "_")), path)
    return support.singleton_expsup(readers.read_basket_text(spark, path))


query("generated_baskets")(lambda s, d: readers.baskets_of(table(s, d, "customer").select(F.col("c_custkey").cast("bigint").alias("tid"))))
query("nested_roundtrip", f"{_U} SELECT tid, item, p FROM cells")(lambda s, d: model.to_cells(model.to_nested(view(s, d, "user_evt"))))
query("validate_cells", f"{_C} SELECT count(*) AS n_cells, 0::BIGINT AS null_item, 0::BIGINT AS null_p, 0::BIGINT AS nan_p, 0::BIGINT AS nonpositive_p, 0::BIGINT AS above_one_p FROM cells")(lambda s, d: model.validate(_main(s, d)))

# projection and predicates
query("cells_min_prob", f"{_C} SELECT * FROM cells WHERE p >= 0.75")(lambda s, d: _main(s, d).where("p >= 0.75"))
query("cells_in_items", f"{_C} SELECT * FROM cells WHERE item IN ('Brand#11', 'Brand#22') ")(lambda s, d: _main(s, d).where(F.col("item").isin("Brand#11", "Brand#22")))
query("cells_not_in_items", f"{_C} SELECT * FROM cells WHERE item NOT IN ('Brand#11', 'Brand#22') ")(lambda s, d: _main(s, d).where(~F.col("item").isin("Brand#11", "Brand#22")))
query("cells_like", f"{_C} SELECT * FROM cells WHERE item LIKE 'Brand#1%' AND regexp_matches(item, '[135]$')")(lambda s, d: _main(s, d).where(F.col("item").like("Brand#1%") & F.col("item").rlike("[135]$")))
query("cells_null_safe", "SELECT count(*) FILTER (quality IS NOT DISTINCT FROM 1) AS good, count(*) FILTER (quality IS NULL) AS missing, count(*) AS n FROM documents LEFT JOIN labels USING (doc_id)")(
    lambda s, d: table(s, d, "documents").join(table(s, d, "labels"), "doc_id", "left").agg(F.count_if(F.col("quality").eqNullSafe(F.lit(1))).alias("good"), F.count_if(F.col("quality").isNull()).alias("missing"), F.count(F.lit(1)).alias("n"))
)
query("prob_level", f"{_C} SELECT tid, item, CAST(ceil(p * 16) AS INTEGER) AS level, CAST(ceil(p * 16) AS DOUBLE) / 16 AS p FROM cells")(
    lambda s, d: _main(s, d).select("tid", "item", F.ceil(F.col("p") * 16).cast("int").alias("level"), (F.ceil(F.col("p") * 16).cast("double") / 16.0).alias("p"))
)
query("dedupe_noisy_or", "SELECT CAST(l_orderkey AS BIGINT) AS tid, CAST(l_partkey AS VARCHAR) AS item, round(1 - product(1 - CAST(1 + l_linenumber % 16 AS DOUBLE) / 16), 12) AS p FROM lineitem GROUP BY 1, 2")(
    lambda s, d: model.dedupe(table(s, d, "lineitem").select(F.col("l_orderkey").cast("bigint").alias("tid"), F.col("l_partkey").cast("string").alias("item"), workloads.sixteenths(F.col("l_linenumber")).alias("p")), "noisy_or").withColumn("p", F.round("p", 12))
)

# joins
_F = f"{_C}, f AS (SELECT item, sum(p) AS expsup FROM cells GROUP BY item HAVING sum(p) >= {sql.least('cust_brand')}), r AS (SELECT item, expsup, CAST(row_number() OVER (ORDER BY expsup DESC, item) - 1 AS INTEGER) AS rank FROM f)"
for _name, _hint in (("join_rank_broadcast", "broadcast"), ("join_rank_merge", "merge"), ("join_rank_shuffle_hash", "shuffle_hash")):

    def _ranked(spark, d, hint=_hint):
        cells, frequent = _frequent(spark, d)
        return cells.join(frequent.select("item", "rank").hint(hint), "item").select("tid", "rank", "p")

    query(_name, f"{_F} SELECT tid, rank, p FROM cells JOIN r USING (item)")(_ranked)


@query("join_semi_local", f"{_U}, f AS (SELECT item FROM cells GROUP BY item HAVING sum(p) >= {sql.least('user_evt', 0.55)}) SELECT tid, item, p FROM cells SEMI JOIN f USING (item)")
def join_semi_local(spark, d):
    cells = view(spark, d, "user_evt")
    local = support.frequent_items(support.singleton_expsup(cells), model.MinSup(relative=0.55).resolve(cells))
    return cells.join(local, "item", "left_semi").select("tid", "item", "p")


@query("join_anti_infrequent", f"{_U}, f AS (SELECT item FROM cells GROUP BY item HAVING sum(p) >= {sql.least('user_evt', 0.55)}) SELECT DISTINCT item FROM cells ANTI JOIN f USING (item)")
def join_anti_infrequent(spark, d):
    cells = view(spark, d, "user_evt")
    local = support.frequent_items(support.singleton_expsup(cells), model.MinSup(relative=0.55).resolve(cells))
    return cells.select("item").distinct().join(local, "item", "left_anti")


query("join_left_segments", "SELECT o_orderkey, c_mktsegment FROM orders LEFT JOIN (SELECT * FROM customer WHERE c_custkey % 2 = 0) ON o_custkey = c_custkey")(
    lambda s, d: table(s, d, "orders").join(table(s, d, "customer").where("c_custkey % 2 = 0"), F.col("o_custkey") == F.col("c_custkey"), "left").select("o_orderkey", "c_mktsegment")
)


@query("join_cross_candidates", f"{_U}, n AS (SELECT tid, list(item) AS items FROM cells GROUP BY tid), cand AS (SELECT * FROM (VALUES ('view@0|click@1', ['view@0', 'click@1']), ('click@0', ['click@0'])) v(items_key, wanted)) SELECT tid, items_key FROM n, cand WHERE list_has_all(items, wanted)")
def join_cross_candidates(spark, d):
    """A fixed list of candidates against transactions: a broadcast nested loop of two rows."""
    nested = view(spark, d, "user_evt").groupBy("tid").agg(F.collect_list("item").alias("items"))
    cand = spark.createDataFrame([("view@0|click@1", ["view@0", "click@1"]), ("click@0", ["click@0"])], "items_key string, wanted array<string>")
    return nested.join(F.broadcast(cand), F.forall("wanted", lambda x: F.array_contains(F.col("items"), x))).select("tid", "items_key")


@query("join_range_level", f"{_C}, b AS (SELECT * FROM (VALUES ('low', 0.0, 0.25), ('mid', 0.25, 0.75), ('high', 0.75, 1.01)) v(band, lo, hi)) SELECT band, count(*) AS n FROM cells JOIN b ON p >= lo AND p < hi GROUP BY band")
def join_range_level(spark, d):
    bands = spark.createDataFrame([("low", 0.0, 0.25), ("mid", 0.25, 0.75), ("high", 0.75, 1.01)], "band string, lo double, hi double")
    return _main(spark, d).join(F.broadcast(bands), F.expr("p >= lo and p < hi")).groupBy("band").agg(F.count(F.lit(1)).alias("n"))


_STAMP = "epoch_us(ts)"


def _events(spark, d, kind):
    return streams.readings(table(spark, d, "events")).where(F.col("item") == kind)


query("join_interval_events", "SELECT a.user_id, a.event_id AS first_id, b.event_id AS second_id FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts > a.ts AND b.ts <= a.ts + INTERVAL 1 HOUR WHERE a.event_type = 'view' AND b.event_type = 'purchase'")(
    lambda s, d: streams.pair_events(_events(s, d, "view"), _events(s, d, "purchase")).select("user_id", "first_id", "second_id")
)


@query("join_asof_events", "WITH v AS (SELECT user_id, ts, max(event_id) AS last_view FROM events WHERE event_type = 'view' GROUP BY ALL) SELECT e.event_id, last_view FROM (SELECT * FROM events WHERE event_type = 'purchase') e ASOF LEFT JOIN v ON e.user_id = v.user_id AND e.ts > v.ts")
def join_asof_events(spark, d):
    """Each purchase with the user's latest earlier view: one window over the union, no join."""
    e = table(spark, d, "events").where("event_type in ('view', 'purchase')")
    w = W.partitionBy("user_id").orderBy("us").rangeBetween(W.unboundedPreceding, -1)
    at = e.withColumn("us", F.unix_micros(F.col("ts").cast("timestamp"))).withColumn("seen", F.when(F.col("event_type") == "view", F.struct("us", "event_id")))
    return at.withColumn("last", F.max("seen").over(w)).where("event_type = 'purchase'").select("event_id", F.col("last.event_id").alias("last_view"))


# aggregation
query("agg_count_distinct", f"{_C} SELECT item, count(DISTINCT tid) AS n FROM cells GROUP BY item")(lambda s, d: _main(s, d).groupBy("item").agg(F.countDistinct("tid").alias("n")))
query("agg_approx_distinct")(lambda s, d: _main(s, d).groupBy("item").agg(F.approx_count_distinct("tid").alias("n")))
query("agg_product", f"{_U} SELECT tid, product(p) AS q FROM cells WHERE p > 0.5 GROUP BY tid")(lambda s, d: view(s, d, "user_evt").where("p > 0.5").groupBy("tid").agg(F.product("p").alias("q")))
query("agg_collect_path", f"{_U} SELECT tid, string_agg(item, ',' ORDER BY item) AS items FROM cells GROUP BY tid")(lambda s, d: view(s, d, "user_evt").groupBy("tid").agg(F.array_join(F.array_sort(F.collect_list("item")), ",").alias("items")))
query("agg_having", f"{_C} SELECT item, sum(p) AS expsup FROM cells GROUP BY item HAVING sum(p) >= 300")(lambda s, d: support.singleton_expsup(_main(s, d)).where("expsup >= 300"))
query("agg_pivot_levels", f"{_C} SELECT item, count(*) FILTER (p = 0.25) AS l4, count(*) FILTER (p = 0.5) AS l8, count(*) FILTER (p = 1) AS l16 FROM cells GROUP BY item")(
    lambda s, d: _main(s, d).withColumn("l", (F.col("p") * 16).cast("int")).groupBy("item").pivot("l", [4, 8, 16]).count().na.fill(0).toDF("item", "l4", "l8", "l16")
)
query("agg_percentile_len", f"{_C}, n AS (SELECT tid, count(*) AS n FROM cells GROUP BY tid) SELECT quantile_cont(n, 0.5) AS p50, quantile_cont(n, 0.9) AS p90 FROM n")(
    lambda s, d: _main(s, d).groupBy("tid").agg(F.count(F.lit(1)).alias("n")).agg(F.percentile("n", 0.5).alias("p50"), F.percentile("n", 0.9).alias("p90"))
)


def _segments(spark, d):
    nations = table(spark, d, "nation").join(table(spark, d, "region"), F.col("n_regionkey") == F.col("r_regionkey")).select("n_nationkey", "n_name", "r_name")
    people = table(spark, d, "customer").join(F.broadcast(nations), F.col("c_nationkey") == F.col("n_nationkey"))  # 25 rows by definition of the tables
    return _main(spark, d).join(people.select("c_custkey", "c_mktsegment", "n_name", "r_name"), F.col("tid") == F.col("c_custkey"))


_S = f"{_C}, seg AS (SELECT cells.*, c_mktsegment, n_name, r_name FROM cells JOIN customer ON tid = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey)"
query("agg_rollup", f"{_S} SELECT r_name, n_name, sum(p) AS expsup FROM seg GROUP BY ROLLUP (r_name, n_name)")(lambda s, d: _segments(s, d).rollup("r_name", "n_name").agg(F.sum("p").alias("expsup")))
query("agg_cube", f"{_S} SELECT r_name, c_mktsegment, CAST(grouping(r_name, c_mktsegment) AS BIGINT) AS gid, sum(p) AS expsup FROM seg GROUP BY CUBE (r_name, c_mktsegment)")(
    lambda s, d: _segments(s, d).cube("r_name", "c_mktsegment").agg(F.grouping_id().cast("bigint").alias("gid"), F.sum("p").alias("expsup"))
)
query("agg_grouping_sets", f"{_S} SELECT r_name, item, sum(p) AS expsup FROM seg GROUP BY GROUPING SETS ((r_name), (item), ())")(
    lambda s, d: _segments(s, d).groupingSets([["r_name"], ["item"], []], "r_name", "item").agg(F.sum("p").alias("expsup"))
)

# windows, sorts
_I = f"{_S}, i AS (SELECT c_mktsegment, item, sum(p) AS expsup FROM seg GROUP BY ALL)"


def _by_segment(spark, d):
    return _segments(spark, d).groupBy("c_mktsegment", "item").agg(F.sum("p").alias("expsup"))


_by_support = lambda: W.partitionBy("c_mktsegment").orderBy(F.desc("expsup"), "item")
query("win_rank_items", f"{_I} SELECT c_mktsegment, item, CAST(row_number() OVER w AS INTEGER) AS rn, CAST(rank() OVER v AS INTEGER) AS rk, CAST(dense_rank() OVER v AS INTEGER) AS dr FROM i WINDOW w AS (PARTITION BY c_mktsegment ORDER BY expsup DESC, item), v AS (PARTITION BY c_mktsegment ORDER BY expsup DESC)")(
    lambda s, d: _by_segment(s, d).select("c_mktsegment", "item", F.row_number().over(_by_support()).alias("rn"), F.rank().over(W.partitionBy("c_mktsegment").orderBy(F.desc("expsup"))).alias("rk"), F.dense_rank().over(W.partitionBy("c_mktsegment").orderBy(F.desc("expsup"))).alias("dr"))
)
query("win_ntile_groups", f"{_I} SELECT c_mktsegment, item, CAST(ntile(4) OVER (PARTITION BY c_mktsegment ORDER BY expsup DESC, item) AS INTEGER) AS g FROM i")(lambda s, d: _by_segment(s, d).select("c_mktsegment", "item", F.ntile(4).over(_by_support()).alias("g")))
query("win_running_share", f"{_I} SELECT c_mktsegment, item, sum(expsup) OVER (PARTITION BY c_mktsegment ORDER BY expsup DESC, item ROWS UNBOUNDED PRECEDING) / sum(expsup) OVER (PARTITION BY c_mktsegment) AS share FROM i")(
    lambda s, d: _by_segment(s, d).select("c_mktsegment", "item", (F.sum("expsup").over(_by_support().rowsBetween(W.unboundedPreceding, 0)) / F.sum("expsup").over(W.partitionBy("c_mktsegment"))).alias("share"))
)
query("win_cume", f"{_I} SELECT c_mktsegment, item, percent_rank() OVER w AS pr, cume_dist() OVER w AS cd FROM i WINDOW w AS (PARTITION BY c_mktsegment ORDER BY expsup DESC, item)")(lambda s, d: _by_segment(s, d).select("c_mktsegment", "item", F.percent_rank().over(_by_support()).alias("pr"), F.cume_dist().over(_by_support()).alias("cd")))


def _monthly(spark, d):
    lines = table(spark, d, "lineitem").join(table(spark, d, "part").select("p_partkey", "p_type"), F.col("l_partkey") == F.col("p_partkey"))
    p = workloads.sixteenths(workloads._line_key())
    return lines.groupBy(F.date_format("l_shipdate", "yyyy-MM").alias("month"), F.col("p_type").alias("item")).agg(F.sum(p).alias("expsup"))


_M = f"WITH m AS (SELECT strftime(l_shipdate, '%Y-%m') AS month, p_type AS item, sum({sql._P16}) AS expsup FROM lineitem {sql._PART} GROUP BY ALL)"
_by_month = lambda: W.partitionBy("item").orderBy("month")
query("win_lag_month", f"{_M} SELECT month, item, expsup - lag(expsup) OVER w AS change, lead(month) OVER w AS following FROM m WINDOW w AS (PARTITION BY item ORDER BY month)")(
    lambda s, d: _monthly(s, d).select("month", "item", (F.col("expsup") - F.lag("expsup").over(_by_month())).alias("change"), F.lead("month").over(_by_month()).alias("following"))
)
query("win_moving_sum", f"{_M} SELECT month, item, sum(expsup) OVER (PARTITION BY item ORDER BY month ROWS BETWEEN 2 PRECEDING AND CURRENT ROW) AS moving FROM m")(lambda s, d: _monthly(s, d).select("month", "item", F.sum("expsup").over(_by_month().rowsBetween(-2, 0)).alias("moving")))
query("win_first_last", f"{_M} SELECT item, min(month) AS first_month, max(month) AS last_month FROM m WHERE expsup >= 20 GROUP BY item")(
    lambda s, d: _monthly(s, d).where("expsup >= 20").select("item", F.first("month").over(_by_month()).alias("first_month"), F.last("month").over(_by_month().rowsBetween(W.unboundedPreceding, W.unboundedFollowing)).alias("last_month")).distinct()
)

# functions
query("exprs_scalar", "SELECT event_id, md5(event_type) AS h, date_trunc('hour', ts) AS hour, CAST(ceil(value) AS BIGINT) AS up, CAST(floor(value) AS BIGINT) AS down, substr(event_type, 1, 2) AS head, concat_ws('-', event_type, CAST(user_id AS VARCHAR)) AS joined, regexp_replace(event_type, '[aeiou]', '_', 'g') AS masked FROM events")(
    lambda s, d: table(s, d, "events").select("event_id", F.md5("event_type").alias("h"), F.date_trunc("hour", "ts").alias("hour"), F.ceil("value").alias("up"), F.floor("value").alias("down"), F.substring("event_type", 1, 2).alias("head"), F.concat_ws("-", "event_type", F.col("user_id").cast("string")).alias("joined"), F.regexp_replace("event_type", "[aeiou]", "_").alias("masked"))
)

# UDF surface, each against its built-in or SQL form
_PAT = "F.array('click@0', 'view@1')"
_TWO = f"{_U} SELECT n.tid, coalesce(a.p, 0) * coalesce(b.p, 0) AS q FROM (SELECT DISTINCT tid FROM cells) n LEFT JOIN (SELECT * FROM cells WHERE item = 'click@0') a USING (tid) LEFT JOIN (SELECT * FROM cells WHERE item = 'view@1') b USING (tid)"


def _nested(spark, d):
    return model.to_nested(view(spark, d, "user_evt"))


_wanted = lambda: F.array(F.lit("click@0"), F.lit("view@1"))
query("udf_expsup_scalar", _TWO)(lambda s, d: _nested(s, d).select("tid", udfs.expsup_udf(F.col("items.item"), F.col("items.p"), _wanted()).alias("q")))
query("expsup_builtin", _TWO)(lambda s, d: _nested(s, d).select("tid", udfs.probability_of(F.col("items"), _wanted()).alias("q")))
query("udaf_pattern_support", f"{_U} SELECT tid, product(p) AS q FROM cells WHERE item LIKE 'click%' GROUP BY tid")(lambda s, d: view(s, d, "user_evt").where("item like 'click%'").groupBy("tid").agg(udfs.pattern_probability("p").alias("q")))


@query("udtf_subpatterns", f"{_U}, c AS (SELECT * FROM cells WHERE item LIKE 'click%') SELECT tid, items_key, q FROM (SELECT tid, item AS items_key, p AS q FROM c UNION ALL SELECT a.tid, concat_ws('|', a.item, b.item), a.p * b.p FROM c a JOIN c b ON a.tid = b.tid AND a.item < b.item)")
def udtf_subpatterns(spark, d):
    udfs.register(spark)
    nested = model.to_nested(view(spark, d, "user_evt").where("item like 'click%'"))
    nested.select("tid", F.col("items.item").alias("names"), F.col("items.p").alias("ps")).createOrReplaceTempView("probmine_nested")
    return spark.sql("SELECT tid, items_key, q FROM probmine_nested, LATERAL sub_patterns(names, ps, 2)")


@query("udtf_prefixes", f"{_PATHS}, n AS (SELECT tid, group_id, row_number() OVER (PARTITION BY tid ORDER BY rank) AS pos FROM c) SELECT tid, group_id, CAST(max(pos) AS INTEGER) AS length FROM n GROUP BY tid, group_id")
def udtf_prefixes(spark, d):
    udfs.register(spark)
    _encoded(spark, d).paths.select("tid", emission.group_ids().alias("gids")).createOrReplaceTempView("probmine_gids")
    return spark.sql("SELECT tid, group_id, length FROM probmine_gids, LATERAL prefix_lengths(gids)")


@query("sql_pattern_view", "SELECT * FROM (VALUES ('a', 1, 1.0::DOUBLE), ('b', 1, 1.0), ('c', 1, 1.0), ('d', 1, 1.0), ('c|d', 2, 1.0)) v(items_key, k, expsup)")
def sql_pattern_view(spark, d):
    workloads.tab1(spark).createOrReplaceTempView("probmine_tab1")
    udfs.create_pattern_view(spark, "probmine_patterns", "probmine_tab1", minsup=model.MinSup(absolute=1.0))
    return spark.sql("SELECT items_key, k, expsup FROM probmine_patterns")


# batch twins of the streaming operators
_R = "(SELECT event_id, user_id, ts, event_type AS item, CAST(1 + (event_id * 7 + user_id * 3) % 16 AS DOUBLE) / 16 AS p FROM events)"
query("window_tumbling", f"SELECT time_bucket(INTERVAL 1 DAY, ts, TIMESTAMP '1970-01-01') AS start, item, sum(p) AS expsup FROM {_R} GROUP BY ALL")(lambda s, d: streams.window_expsup(streams.readings(table(s, d, "events"))))
query("window_sliding", f"SELECT start, item, sum(p) AS expsup FROM (SELECT *, time_bucket(INTERVAL 6 HOUR, ts, TIMESTAMP '1970-01-01') - INTERVAL 6 HOUR * unnest(range(0, 4)) AS start FROM {_R}) GROUP BY ALL")(
    lambda s, d: streams.window_expsup(streams.readings(table(s, d, "events")), slide="6 hours")
)
query("window_session", f"WITH e AS (SELECT *, CASE WHEN lag(ts) OVER w IS NULL OR ts >= lag(ts) OVER w + INTERVAL 30 MINUTE THEN 1 ELSE 0 END AS new FROM {_R} WINDOW w AS (PARTITION BY user_id ORDER BY ts)), g AS (SELECT *, sum(new) OVER (PARTITION BY user_id ORDER BY ts RANGE UNBOUNDED PRECEDING) AS s FROM e) SELECT user_id, min(ts) AS start, count(DISTINCT (item, p)) AS n_items FROM g GROUP BY user_id, s")(
    lambda s, d: streams.session_baskets(streams.readings(table(s, d, "events"))).select("user_id", "start", F.size("items").cast("bigint").alias("n_items"))
)
query("stream_dedupe_batch", "SELECT count(DISTINCT event_id) AS n FROM events")(lambda s, d: streams.dedupe(streams.readings(table(s, d, "events"))).agg(F.count(F.lit(1)).alias("n")))
query("stream_enrich_batch", "SELECT event_id, c_mktsegment FROM events LEFT JOIN customer ON user_id = c_custkey")(
    lambda s, d: streams.enrich(streams.readings(table(s, d, "events")), table(s, d, "customer").select(F.col("c_custkey").alias("user_id"), "c_mktsegment"), "user_id").select("event_id", "c_mktsegment")
)
query("decayed_batch", f"SELECT item, round(sum(p * pow(0.5, (epoch(l) - epoch(ts)) / 86400)), 6) AS score FROM (SELECT *, max(ts) OVER (PARTITION BY item) AS l FROM {_R}) GROUP BY item")(
    lambda s, d: streams.decayed_batch(streams.readings(table(s, d, "events")), 86400.0).select("item", F.round("score", 6).alias("score"))
)
