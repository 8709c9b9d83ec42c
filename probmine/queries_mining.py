"""Queries of the miners, their stages, variants, baselines and measures."""

from __future__ import annotations

from pyspark.sql import functions as F

from . import oracle_sql as sql
from .functions.probability import portable_draw
from .operators import baselines, emission, grouping, levelwise, measures, miner, patterns, relational, sampling, scheduling, support, walk
from .operators import node_counts as node_counts_of
from .operators.miner import GroupTreeMiner
from .plans import planner
from .plans.shared import stored
from .registry import query
from .sources import model, workloads
from .sources.workloads import THRESHOLDS, view

MAIN = "cust_brand"


def _minsup(name: str) -> model.MinSup:
    return model.MinSup(relative=THRESHOLDS[name])


def _main(spark, d):
    return view(spark, d, MAIN)


def _encoded(spark, d, n_groups=4, how="contiguous", name=MAIN):
    return miner.prepare(view(spark, d, name), _minsup(name), n_groups, how)


def mined(spark, d, name=MAIN, **options):
    return GroupTreeMiner(_minsup(name), **options).mine(view(spark, d, name))


for _name in workloads.VIEWS:
    query(f"singleton_expsup_{_name}", f"{sql.with_cells(_name)} SELECT item, sum(p) AS expsup FROM cells GROUP BY item")(lambda s, d, n=_name: support.singleton_expsup(view(s, d, n)))
    query(f"occurrence_{_name}", f"{sql.with_cells(_name)} SELECT item, count(*) AS n FROM cells GROUP BY item")(lambda s, d, n=_name: support.occurrence_count(view(s, d, n)))
    query(f"frequent_items_{_name}", f"{sql.with_cells(_name)} SELECT item, sum(p) AS expsup FROM cells GROUP BY item HAVING sum(p) >= {sql.least(_name)}")(
        lambda s, d, n=_name: support.frequent_items(support.singleton_expsup(c := view(s, d, n)), _minsup(n).resolve(c))
    )
    query(f"mine_tree_{_name}", sql.patterns(_name))(lambda s, d, n=_name: mined(s, d, n))

_ALL = sql.patterns(MAIN)
query("mine_direct", _ALL)(lambda s, d: mined(s, d, conditional="direct"))
query("mine_projected", _ALL)(lambda s, d: mined(s, d, conditional="projected"))
query("mine_relational", _ALL)(lambda s, d: mined(s, d, engine="relational"))
query("mine_auto", _ALL)(lambda s, d: mined(s, d, engine="auto"))
query("mine_split_items", _ALL)(lambda s, d: mined(s, d, split_items=True))
query("mine_round_robin", _ALL)(lambda s, d: mined(s, d, n_groups=5, grouping="round_robin"))
query("mine_balanced", _ALL)(lambda s, d: mined(s, d, n_groups=5, grouping="balanced"))
query("mine_one_worker", _ALL)(lambda s, d: mined(s, d, n_groups=4, workers=1))
query("mine_levelwise", _ALL)(lambda s, d: levelwise.mine(_main(s, d), _minsup(MAIN)))
query("mine_serial", _ALL)(lambda s, d: miner.mine_serial(_main(s, d), _minsup(MAIN)))
query("mine_max_len_2", sql.patterns(MAIN, 2))(lambda s, d: mined(s, d, max_len=2))


@query("mine_relational_waves", _ALL)
def mine_relational_waves(spark, d):
    e = _encoded(spark, d)
    return miner.singletons(e.items).unionByName(miner.decode(relational.grow(e.paths, e.minsup, wave_items=10), e.items, e.n_items))


_PRECISE = sql.pattern_ctes("user_evt", None, 0.9, upto=9, source=f"WITH cells AS (SELECT tid, item, 1.0::DOUBLE AS p FROM ({sql.VIEWS['user_evt']}))")
_PRECISE_SQL = "\n".join(_PRECISE)


def _precise(spark, d):
    return workloads.precise(view(spark, d, "user_evt"))


query("mine_precise", _PRECISE_SQL)(lambda s, d: GroupTreeMiner(model.MinSup(relative=0.9)).mine(_precise(s, d)))
query("precise_growth_library", _PRECISE_SQL)(lambda s, d: baselines.precise_growth(_precise(s, d), model.MinSup(relative=0.9)))
query("precise_levelwise", _PRECISE_SQL)(lambda s, d: baselines.precise_levelwise(_precise(s, d), model.MinSup(relative=0.9)))
query("naive_singletons", f"{sql.with_cells(MAIN)} SELECT item, count(*) AS n FROM cells GROUP BY item HAVING count(*) >= 400")(lambda s, d: baselines.naive_singletons(_main(s, d), 400))

_RANKED = f"""{sql.with_cells(MAIN)}, f AS (SELECT item, sum(p) AS expsup FROM cells GROUP BY item HAVING sum(p) >= {sql.least(MAIN)}),
r AS (SELECT item, expsup, CAST(row_number() OVER (ORDER BY expsup DESC, item) - 1 AS INTEGER) AS rank FROM f),
g AS (SELECT *, CAST(ntile(4) OVER (ORDER BY rank) AS INTEGER) AS group_id FROM r)"""
_PATHS = f"{_RANKED}, c AS (SELECT tid, rank, p, group_id FROM cells JOIN g USING (item))"
query("rank_groups", f"{_RANKED} SELECT item, expsup, rank, group_id FROM g")(lambda s, d: _encoded(s, d).items.select("item", "expsup", "rank", "group_id"))
query("rank_groups_round_robin", f"{_RANKED} SELECT item, rank, CAST(rank % 4 + 1 AS INTEGER) AS group_id FROM r")(lambda s, d: _encoded(s, d, how="round_robin").items.select("item", "rank", "group_id"))


def _path_text(path="path"):
    return F.array_join(F.transform(path, lambda c: F.concat_ws(":", c["rank"].cast("string"), (c["p"] * 16).cast("int").cast("string"))), ",")


_TEXT = "string_agg(rank || ':' || CAST(p * 16 AS INTEGER), ',' ORDER BY rank)"
query("encoded_paths", f"{_PATHS} SELECT tid, {_TEXT} AS path FROM c GROUP BY tid")(lambda s, d: _encoded(s, d).paths.select("tid", _path_text().alias("path")))
query("group_id_lists", f"{_PATHS} SELECT tid, string_agg(CAST(group_id AS VARCHAR), ',' ORDER BY rank) AS gids FROM c GROUP BY tid")(
    lambda s, d: _encoded(s, d).paths.select("tid", F.array_join(F.transform(emission.group_ids(), lambda g: g.cast("string")), ",").alias("gids"))
)
_PREFIX = f"""{_PATHS}, last AS (SELECT tid, group_id, max(rank) AS r FROM c GROUP BY ALL),
pre AS (SELECT last.tid, last.group_id, {_TEXT} AS path, count(*) AS cells FROM last JOIN c ON c.tid = last.tid AND c.rank <= last.r GROUP BY ALL)"""
query("group_prefixes", f"{_PREFIX} SELECT group_id, path FROM pre")(lambda s, d: emission.group_prefixes(_encoded(s, d).paths).select("group_id", _path_text().alias("path")))
query("compressed_paths", f"{_PREFIX} SELECT group_id, path, count(*) AS n FROM pre GROUP BY ALL")(lambda s, d: emission.compress(emission.group_prefixes(_encoded(s, d).paths)).select("group_id", _path_text().alias("path"), "n"))
query("group_sizes", f"{_PREFIX} SELECT group_id, count(*) AS prefixes, CAST(sum(cells) AS BIGINT) AS cells FROM pre GROUP BY 1")(lambda s, d: planner.group_sizes(_encoded(s, d).paths))
query(
    "replication",
    f"{_PREFIX} SELECT (SELECT count(*) FROM c) AS kept_cells, CAST((SELECT sum(cells) FROM pre) AS BIGINT) AS emitted_cells, (SELECT count(*) FROM pre) AS prefixes, (SELECT count(*) FROM (SELECT DISTINCT group_id, path FROM pre)) AS distinct_prefixes, CAST((SELECT sum(cells) FROM pre) AS DOUBLE) / (SELECT count(*) FROM c) AS replication",
)(lambda s, d: measures.emission_stats(_encoded(s, d)))
query("ranking_fallacy", f"{sql.with_cells(MAIN)}, b AS (SELECT item, sum(p) AS expsup, count(*) AS n FROM cells GROUP BY item) SELECT item, expsup, n, CAST(row_number() OVER (ORDER BY expsup DESC, item) AS INTEGER) AS rank_expsup, CAST(row_number() OVER (ORDER BY n DESC, item) AS INTEGER) AS rank_count FROM b")(
    lambda s, d: support.compare_rankings(_main(s, d))
)
query("pair_expsup", f"{sql.with_cells(MAIN)} SELECT a.item AS item_a, b.item AS item_b, sum(a.p * b.p) AS expsup FROM cells a JOIN cells b ON a.tid = b.tid AND a.item < b.item GROUP BY ALL")(lambda s, d: support.pair_expsup(_main(s, d)))
query("triple_expsup", f"{sql.with_cells('user_evt')} SELECT a.item AS item_a, b.item AS item_b, c.item AS item_c, sum(a.p * b.p * c.p) AS expsup FROM cells a JOIN cells b ON a.tid = b.tid AND a.item < b.item JOIN cells c ON a.tid = c.tid AND b.item < c.item GROUP BY ALL")(
    lambda s, d: support.triple_expsup(view(s, d, "user_evt"))
)
_EXACT2 = "SELECT items_key, k, expsup FROM pat WHERE k = 2"
query("itemset_expsup", sql.over_patterns(MAIN, _EXACT2, 2))(lambda s, d: support.itemset_expsup(c := _main(s, d), stored(patterns.with_items(mined(s, d, max_len=2).where("k = 2")).select("items_key", "items"), "wanted")))
_Q = "FROM (SELECT concat_ws('|', a.item, b.item) AS items_key, a.p * b.p AS q FROM cells a JOIN cells b ON a.tid = b.tid AND a.item < b.item) JOIN pat2 USING (items_key)"
query("variance", sql.over_patterns(MAIN, f", pat2 AS (SELECT items_key FROM pat WHERE k = 2) SELECT items_key, sum(q) AS expsup, sum(q * (1 - q)) AS variance {_Q} GROUP BY 1", 2))(
    lambda s, d: support.variance(_main(s, d), stored(patterns.with_items(mined(s, d, max_len=2).where("k = 2")).select("items_key", "items"), "wanted"))
)
query("tab1_patterns", "SELECT * FROM (VALUES ('a', 1, 1.0::DOUBLE), ('b', 1, 1.0), ('c', 1, 1.0), ('d', 1, 1.0), ('c|d', 2, 1.0)) v(items_key, k, expsup)")(lambda s, d: GroupTreeMiner(model.MinSup(absolute=1.0), 2).mine(workloads.tab1(s)))
_T3 = sql.pattern_ctes("tab3", 5, 0.375)
query("tab3_patterns", "\n".join(_T3))(lambda s, d: GroupTreeMiner(model.MinSup(absolute=3.0)).mine(workloads.tab3(s), order=list(workloads.TAB3_ORDER)))

# sampled worlds
_DRAW = "CAST(CAST('0x' || substr(md5(concat_ws('|', 1, w, tid, item)), 1, 8) AS BIGINT) + 1 AS DOUBLE) / 4294967296"


def _worlds_sql(k: int = 2, keep: str = "<=") -> str:
    return f"{sql.with_cells(MAIN)}, worlds AS (SELECT w AS world, tid, item FROM cells, (VALUES {', '.join(f'({w})' for w in range(k))}) v(w) WHERE {_DRAW} {keep} p)"


_WORLDS, _WORLDS_INVERTED = _worlds_sql(), _worlds_sql(keep=">=")
query("world_sample", f"{_WORLDS} SELECT world, tid, item FROM worlds")(lambda s, d: sampling.draw_worlds(_main(s, d)))
query("world_sample_as_printed", f"{_WORLDS_INVERTED} SELECT world, tid, item FROM worlds")(lambda s, d: sampling.draw_worlds(_main(s, d), rule="as_printed"))
query("world_support", f"{_WORLDS} SELECT world, item, count(*) AS n FROM worlds GROUP BY ALL")(lambda s, d: sampling.draw_worlds(_main(s, d)).groupBy("world", "item").agg(F.count(F.lit(1)).alias("n")))


def _sample_ctes(k: int = 2, world: int | None = None, slack: float = 0.0):
    """Patterns of k pooled worlds, or of one of them; supports are counts in the sample."""
    which = f"SELECT tid, item, 1.0::DOUBLE AS p FROM worlds WHERE world = {world}" if world is not None else "SELECT world::BIGINT * 1000000000 + tid AS tid, item, 1.0::DOUBLE AS p FROM worlds"
    share = THRESHOLDS[MAIN] * (1 - slack)
    ctes, body = sql.pattern_ctes(MAIN, relative=share if world is not None else share * k, upto=5, source=f"{_worlds_sql(k)}, original AS (SELECT * FROM cells), pooled AS ({which})")
    # the sample takes the cells' place; the threshold counts original transactions
    ctes = ctes.replace("FROM cells GROUP BY 1 HAVING", "FROM pooled GROUP BY 1 HAVING").replace("FROM cells WHERE item IN (SELECT i1 FROM s1)", "FROM pooled WHERE item IN (SELECT i1 FROM s1)")
    return ctes, body


_SC, _SB = _sample_ctes()
query("concat_estimate", f"{_SC}, pat AS ({_SB}) SELECT items_key, k, expsup / 2 AS expsup FROM pat")(lambda s, d: sampling.SampledMiner(_minsup(MAIN), verify=False).mine(_main(s, d)))
_EC, _EB = sql.pattern_ctes(MAIN)
query("verified_sample", f"{_SC}, est AS ({_SB}), exact AS ({_EC}\n{_EB}) SELECT exact.* FROM exact SEMI JOIN est USING (items_key)")(lambda s, d: sampling.SampledMiner(_minsup(MAIN)).mine(_main(s, d)))
_EACH = ", ".join(f"w{w} AS ({chr(10).join(_sample_ctes(world=w))})" for w in (0, 1))
for _keep, _votes in (("union", 1), ("intersect", 2)):
    query(f"per_world_{_keep}", f"WITH {_EACH} SELECT items_key, k, sum(expsup) / count(*) AS expsup FROM (SELECT * FROM w0 UNION ALL SELECT * FROM w1) GROUP BY items_key, k HAVING count(*) >= {_votes}")(
        lambda s, d, v=_votes: sampling.SampledMiner(_minsup(MAIN), combine="per_world", votes=v, verify=False).mine(_main(s, d))
    )
_LC, _LB = _sample_ctes(slack=0.05)
query("sampled_slack", f"{_LC}, est AS ({_LB}), exact AS ({_EC}\n{_EB}) SELECT exact.* FROM exact SEMI JOIN est USING (items_key)")(lambda s, d: sampling.SampledMiner(_minsup(MAIN), slack=0.05).mine(_main(s, d)))
query("sampled_library_miner")(lambda s, d: sampling.SampledMiner(model.MinSup(relative=0.5), combine="per_world", builtin=True, verify=False).mine(view(s, d, "user_evt")))


_QUALITY = "SELECT tp, fp, fn, tp / greatest(tp + fp, 1.0::DOUBLE) AS \"precision\", tp / greatest(tp + fn, 1.0::DOUBLE) AS recall, 2 * tp / greatest(2 * tp + fp + fn, 1.0::DOUBLE) AS f1, tp / greatest(tp + fp + fn, 1.0::DOUBLE) AS jaccard, worlds, verified"
_FOUND = ", ".join(f"e{k} AS ({chr(10).join(_sample_ctes(k))})" for k in (1, 2, 4, 8))
_COUNTS = " UNION ALL ".join(
    f"SELECT (SELECT count(*) FROM e{k} SEMI JOIN exact USING (items_key)) AS tp, {f'(SELECT count(*) FROM e{k} ANTI JOIN exact USING (items_key))' if v == 'false' else '0::BIGINT'} AS fp, (SELECT count(*) FROM exact ANTI JOIN e{k} USING (items_key)) AS fn, {k}::INTEGER AS worlds, {v} AS verified"
    for k in (1, 2, 4, 8)
    for v in ("false", "true")
)


@query("sampling_quality", f"WITH {_FOUND}, exact AS ({_EC}\n{_EB}), counts AS ({_COUNTS}) {_QUALITY} FROM counts")
def sampling_quality(spark, d):
    """Precision, recall, F1 and Jaccard for k = 1, 2, 4, 8 worlds, without and with verification."""
    cells = stored(_main(spark, d), "cells")
    exact = stored(GroupTreeMiner(_minsup(MAIN), engine="walk").mine(cells), "exact")
    numbers = (1, 2, 4, 8)
    sampled = stored(sampling.mine_worlds(cells, _minsup(MAIN), numbers), "sampled")
    # one scan verifies the candidates of all numbers of worlds
    true = stored(sampling.exact_filter(sampled, cells, _minsup(MAIN).resolve(cells)), "true")
    rows = None
    for k in numbers:
        raw = sampled.where(F.col("worlds") == k)
        checked = true.join(raw.select("items_key"), "items_key", "left_semi")
        for verified, found in ((False, raw), (True, checked)):
            row = measures.set_quality(found, exact).withColumn("worlds", F.lit(k)).withColumn("verified", F.lit(verified))
            rows = row if rows is None else rows.unionByName(row)
    return rows


@query("sampling_error")
def sampling_error(spark, d):
    """Error of expected supports estimated from k worlds."""
    cells = stored(_main(spark, d), "cells")
    n = model.count_transactions(cells)
    exact = stored(GroupTreeMiner(_minsup(MAIN)).mine(cells), "exact")
    rows = None
    for k in (1, 2, 4, 8):
        row = measures.support_error(sampling.SampledMiner(_minsup(MAIN), k=k, verify=False).mine(cells), exact, n).withColumn("worlds", F.lit(k))
        rows = row if rows is None else rows.unionByName(row)
    return rows


# measures of cost
_LAST_SQL = f"""{sql.with_cells('user_evt')}, r AS (SELECT item, CAST(row_number() OVER (ORDER BY sum(p) DESC, item) - 1 AS INTEGER) AS rank FROM cells GROUP BY item HAVING sum(p) >= {sql.least('user_evt')}),
c AS (SELECT tid, rank, p FROM cells JOIN r USING (item)), own AS (SELECT tid, p AS px FROM c WHERE rank = (SELECT max(rank) FROM r)),
q AS (SELECT c.tid, px, rank, p, string_agg(rank || ':' || p, ',') OVER w AS u FROM c JOIN own USING (tid) WHERE rank < (SELECT max(rank) FROM r) WINDOW w AS (PARTITION BY c.tid ORDER BY rank ROWS UNBOUNDED PRECEDING)),
keep AS (SELECT rank FROM q GROUP BY rank HAVING sum(p * px) >= (SELECT {sql.least('user_evt')})),
v AS (SELECT string_agg(rank || ':' || p, ',') OVER (PARTITION BY tid ORDER BY rank ROWS UNBOUNDED PRECEDING) AS v FROM q SEMI JOIN keep USING (rank)),
links AS (SELECT DISTINCT px, path, n FROM (SELECT tid, px, string_agg(rank || ':' || p, ',' ORDER BY rank) AS path, count(*) AS n FROM q GROUP BY ALL)),
s AS (SELECT CAST((SELECT coalesce(sum(n), 0) FROM links) AS BIGINT) AS up, (SELECT count(DISTINCT u) FROM q WHERE rank <= (SELECT max(rank) FROM keep)) AS down, (SELECT count(DISTINCT u) FROM q) AS whole, (SELECT count(DISTINCT v) FROM v) AS size)
SELECT 'direct' AS engine, up, down, size AS allocated, 0::BIGINT AS freed FROM s UNION ALL SELECT 'projected', up, whole, whole + 1, whole + 1 - size FROM s"""


@query("node_counts_tab3", _LAST_SQL)
def node_counts_tab3(spark, d):
    """The worked example's measure on the users' events: nodes visited, allocated and freed by the conditional tree of the last item."""
    e = _encoded(spark, d, 1, name="user_evt")
    singles = [(r,) for r in range(e.n_items)]
    pairs = [(r, e.n_items - 1) for r in range(e.n_items - 1)]
    sums = walk.supports(walk.cells_of(e.paths), pairs)[:, 0] if pairs else []
    frequent = [p for p, s in zip(pairs, sums) if s >= model.floor_of(e.minsup)]
    counts = node_counts_of.counted(e.paths, singles + frequent, {r: [r] for (r,) in singles}, max_len=2).where(F.col("task_id") == e.n_items - 1)
    counts = stored(counts, "counts")
    direct, projected = (node_counts_of.of_engine(counts, how).select(F.lit(how).alias("engine"), "up", "down", "allocated", "freed") for how in ("direct", "projected"))
    return direct.unionByName(projected)


@query("node_counts")
def node_counts(spark, d):
    """Nodes visited, allocated and freed by each construction, over the whole mining."""
    counts = GroupTreeMiner(_minsup(MAIN)).counters_of(_encoded(spark, d), ("direct", "projected"))
    sums = counts.groupBy("engine").agg(*(F.sum(c).alias(c) for c in ("up", "down", "allocated", "freed", "nodes")))
    return sums.select("up", "down", "allocated", "freed", "nodes", "engine")


_STATS_SQL = f"""{_PATHS}, last AS (SELECT tid, group_id, max(rank) AS r FROM c GROUP BY ALL),
cut AS (SELECT last.group_id, c.tid, c.rank, {_TEXT.replace(" ORDER BY rank)", ") OVER w")} AS u, string_agg(CAST(rank AS VARCHAR), ',') OVER w AS v
  FROM last JOIN c ON c.tid = last.tid AND c.rank <= last.r WINDOW w AS (PARTITION BY last.group_id, c.tid ORDER BY rank ROWS UNBOUNDED PRECEDING))
SELECT group_id, count(*) AS cells, count(DISTINCT u) AS uncertain_nodes, count(DISTINCT v) AS precise_nodes FROM cut GROUP BY 1"""
query("tree_stats", _STATS_SQL)(lambda s, d: measures.tree_stats(_encoded(s, d)))
query("pattern_profile", sql.over_patterns(MAIN, "SELECT k, count(*) AS n, max(expsup) AS max_expsup FROM pat GROUP BY k"))(lambda s, d: measures.pattern_profile(mined(s, d)))


@query("balance")
def balance(spark, d):
    """Static split against stealing over the visited nodes of each item's task."""
    e = _encoded(spark, d)
    costs = GroupTreeMiner(_minsup(MAIN), split_items=True).counters(e).select("group_id", (F.col("up") + F.col("down")).alias("cost")).orderBy("group_id").collect()
    tasks = [(r.group_id, float(r.cost)) for r in costs]
    rows = []
    for n in (1, 2, 3, 4):
        for steal in (False, True):
            out = scheduling.StealingQueues(n, seed=1, steal=steal).run(tasks)
            rows.append((n, steal, out.makespan, out.steals, measures.balance(out.load), measures.speedup(sum(c for _, c in tasks), out.makespan) if out.makespan else 1.0))
    return spark.createDataFrame(rows, "workers int, stealing boolean, makespan double, steals int, balance double, speedup double")


@query("engine_choice")
def engine_choice(spark, d):
    e = _encoded(spark, d)
    rows = [(b, *vars(planner.choose(e, b)).values()) for b in (10**7, 10**4, 10)]
    return spark.createDataFrame(rows, "budget bigint, engine string, split_items boolean, largest bigint, reason string")


# operators on patterns
query("rules", sql.over_patterns("doc_word", """, parts AS (SELECT items_key, expsup, string_split(items_key, '|') AS items, unnest(string_split(items_key, '|')) AS consequent FROM pat WHERE k > 1),
w AS (SELECT *, array_to_string(list_filter(items, lambda x: x != consequent), '|') AS antecedent FROM parts)
SELECT antecedent, consequent, w.expsup, w.expsup / a.expsup AS confidence, w.expsup / a.expsup / c.expsup AS lift
FROM w JOIN pat a ON a.items_key = antecedent JOIN pat c ON c.items_key = consequent WHERE w.expsup / a.expsup >= 0.6"""))(lambda s, d: patterns.rules(stored(mined(s, d, "doc_word"), "patterns"), 0.6))
_SUB = ", sub AS (SELECT expsup AS above, array_to_string(list_filter(items, lambda x: x != o), '|') AS items_key FROM (SELECT expsup, string_split(items_key, '|') AS items, unnest(string_split(items_key, '|')) AS o FROM pat WHERE k > 1))"
query("closed", sql.over_patterns("doc_word", f"{_SUB}, best AS (SELECT items_key, max(above) AS above FROM sub GROUP BY 1) SELECT items_key, k, expsup FROM pat LEFT JOIN best USING (items_key) WHERE above IS NULL OR above < expsup"))(lambda s, d: patterns.closed(stored(mined(s, d, "doc_word"), "patterns")))
query("maximal", sql.over_patterns("doc_word", f"{_SUB} SELECT items_key, k, expsup FROM pat ANTI JOIN sub USING (items_key)"))(lambda s, d: patterns.maximal(stored(mined(s, d, "doc_word"), "patterns")))
query("topk", sql.over_patterns("doc_word", "SELECT items_key, k, expsup FROM pat ORDER BY expsup DESC, k, items_key LIMIT 20"))(lambda s, d: patterns.top_patterns(mined(s, d, "doc_word"), 20))
query("topk_per_len", sql.over_patterns("doc_word", "SELECT items_key, k, expsup, CAST(row_number() OVER (PARTITION BY k ORDER BY expsup DESC, items_key) AS INTEGER) AS place FROM pat QUALIFY place <= 3"))(lambda s, d: patterns.top_per_length(mined(s, d, "doc_word"), 3))
query("pattern_match", sql.over_patterns(MAIN, "SELECT a.tid, concat_ws('|', a.item, b.item) AS items_key, a.p * b.p AS q FROM cells a JOIN cells b ON a.tid = b.tid AND a.item < b.item JOIN pat ON items_key = concat_ws('|', a.item, b.item) WHERE a.p * b.p >= 0.9", 2))(
    lambda s, d: patterns.match(_main(s, d), stored(mined(s, d, max_len=2).where("k = 2"), "patterns"), 0.9)
)
query("patterns_where", sql.over_patterns("doc_word", "SELECT items_key, k, expsup FROM pat WHERE list_contains(string_split(items_key, '|'), 'the') AND NOT list_has_any(string_split(items_key, '|'), ['of']) AND k BETWEEN 2 AND 4"))(
    lambda s, d: patterns.where(mined(s, d, "doc_word"), include=["the"], exclude=["of"], min_len=2, max_len=4)
)


def _year(spark, d, year: int):
    lines = workloads.table(spark, d, "lineitem").join(workloads.table(spark, d, "orders").where(F.year("o_orderdate") == year).select("o_orderkey", "o_custkey"), F.col("l_orderkey") == F.col("o_orderkey"))
    lines = lines.join(workloads.table(spark, d, "part").select("p_partkey", "p_brand"), F.col("l_partkey") == F.col("p_partkey"))
    return workloads._cells(lines, F.col("o_custkey"), F.col("p_brand"), workloads.sixteenths(workloads._line_key()))


def _year_sql(name: str, year: int) -> str:
    cells = sql._grouped("o_custkey", "p_brand", sql._P16, f"(SELECT * FROM {sql._LINES} WHERE year(o_orderdate) = {year}) {sql._PART}")
    ctes, body = sql.pattern_ctes(MAIN, None, 0.03, f"WITH cells AS ({cells})", upto=5)
    return f"{name} AS ({ctes}\n{body})"


_YEARS = f"WITH {_year_sql('a', 1997)}, {_year_sql('b', 1998)}"


def _two_years(spark, d):
    return [stored(GroupTreeMiner(model.MinSup(relative=0.03)).mine(_year(spark, d, y)), "year") for y in (1997, 1998)]


query("set_union_periods", f"{_YEARS} SELECT items_key FROM a UNION SELECT items_key FROM b")(lambda s, d: patterns.compare(*_two_years(s, d), "union"))
query("set_intersect_periods", f"{_YEARS} SELECT items_key FROM a INTERSECT SELECT items_key FROM b")(lambda s, d: patterns.compare(*_two_years(s, d), "intersect"))
query("set_except_periods", f"{_YEARS} SELECT items_key FROM a EXCEPT SELECT items_key FROM b")(lambda s, d: patterns.compare(*_two_years(s, d), "except"))
query("emerging", f"{_YEARS} SELECT items_key FROM b EXCEPT SELECT items_key FROM a")(lambda s, d: patterns.compare(*reversed(_two_years(s, d)), "except"))
query("join_full_compare", f"{_YEARS} SELECT items_key, a.expsup AS expsup_a, b.expsup AS expsup_b FROM a FULL JOIN b USING (items_key)")(lambda s, d: patterns.side_by_side(*_two_years(s, d)))
for _t, _id, _text, _share, _upto in (("conversations", "conv_id", "text", 0.3, 12), ("benchmark", "item_id", "text", 0.1, 6), ("pages", "page_id", "html", 0.6, 12)):
    query(f"text_patterns_{_t}", "\n".join(sql.pattern_ctes("doc_word", None, _share, upto=_upto, source=f"WITH cells AS ({sql.text_view(_t, _id, _text)})")))(
        lambda s, d, t=_t, i=_id, x=_text, m=_share: GroupTreeMiner(model.MinSup(relative=m)).mine(workloads.text_cells(workloads.table(s, d, t), i, x))
    )
__all__ = ["mined", "portable_draw", "grouping"]
