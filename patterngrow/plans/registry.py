"""All registered queries of the mining engine and their SQL twins."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from patterngrow.config import MineConfig, MinSup
from patterngrow.functions.paths import path_prefixes, pattern_bound, register
from patterngrow.functions.aggregates import bounded_topk, common_items
from patterngrow.operators import baselines, load, metrics, rules, shards, skew
from patterngrow.operators.encode import dataset_stats, encode_paths, from_array, limit_lengths, to_transactions, weighted_paths
from patterngrow.operators.freq import assign_groups, build_frequency_index, sketch_candidates
from patterngrow.operators.recursive import RecursiveMiner
from patterngrow.plans import workloads as w
from patterngrow.plans.generations import recursive_range_counts
from patterngrow.plans.mine import mine
from patterngrow.sources.encodings import ENCODING_SQL, ENCODINGS, cust_brand_bits
from patterngrow.sources.tables import load as read
from patterngrow.sources.tables import read_basket_text, read_patterns, shared_path, stored, write_basket_text, write_patterns
from patterngrow.streaming import supports

from . import oracles as o

Query = Callable[[SparkSession, str], DataFrame]
QUERIES: dict[str, Query] = {}
ORACLES: dict[str, str] = {}

COUNT, RATIO = MinSup.count, MinSup.ratio


def register_query(name: str, run: Query, sql: str | None = None) -> None:
    if name in QUERIES:
        raise ValueError(f"{name} is registered twice")
    QUERIES[name] = run
    if sql is not None:
        ORACLES[name] = sql


def query(name: str, sql: str | None = None):
    def keep(run: Query) -> Query:
        register_query(name, run, sql)
        return run

    return keep


def flat(patterns: DataFrame) -> DataFrame:
    return patterns.select("pattern", "n_items", "support")


# data and step 1

for _enc in ENCODINGS:
    if _enc == "toy":  # its query has a given table
        continue
    register_query(
        "dataset_stats_toy" if _enc == "order_size" else f"dataset_stats_{_enc}",
        lambda s, d, e=_enc: dataset_stats(ENCODINGS[e](s, d)),
        f"""WITH t AS ({ENCODING_SQL[_enc]}), z AS (SELECT tid, count(*) AS k FROM t GROUP BY tid), u AS (SELECT count(DISTINCT item) AS unique_items FROM t)
        SELECT count(*) AS records, any_value(unique_items) AS unique_items, CAST(sum(k) AS BIGINT) AS cells, round(sum(k) / count(*), 6) AS avg_length, max(k) AS max_length,
          round(sum(k) / (count(*) * any_value(unique_items)), 6) AS density FROM z, u""",
    )

for _enc, _m in (("order_brand", COUNT(30)), ("doc_word", RATIO(5, 100))):
    register_query(
        f"frequency_index_{_enc}",
        lambda s, d, e=_enc, m=_m: build_frequency_index(ENCODINGS[e](s, d), m).df.select("item", "rank", "support"),
        f"WITH {o.base_ctes(_enc, _m)} SELECT item, rank, support FROM f",
    )


@query("frequency_index_shuffled", f"WITH {o.base_ctes('order_part', COUNT(15))} SELECT item, rank, support FROM f")
def _(spark, sf_dir):
    """The way for more items than the broadcast bound."""
    return build_frequency_index(ENCODINGS["order_part"](spark, sf_dir), COUNT(15), broadcast_items=10).df.select("item", "rank", "support")


@query("sketched_frequency_order_part", f"WITH t AS ({ENCODING_SQL['order_part']}) SELECT item, count(*) AS support FROM t GROUP BY item HAVING count(*) >= 40")
def _(spark, sf_dir):
    long = stored(ENCODINGS["order_part"](spark, sf_dir), shared_path(spark, "transactions"))
    few = sketch_candidates(long, 40)
    return long.join(few, "item", "left_semi").groupBy("item").agg(F.count("*").alias("support")).where("support >= 40")


for _policy in ("round_robin", "contiguous"):
    register_query(
        f"group_map_{_policy}",
        lambda s, d, p=_policy: assign_groups(build_frequency_index(ENCODINGS["order_brand"](s, d), COUNT(30)), 7, p).df.select("item", "gid", F.count("*").over(Window.partitionBy("gid")).alias("group_size")),
        f"WITH {o.base_ctes('order_brand', COUNT(30))}, g AS (SELECT item, CAST({o.gid_sql(7, _policy)} AS INTEGER) AS gid FROM f) SELECT item, gid, count(*) OVER (PARTITION BY gid) AS group_size FROM g",
    )


@query("group_map_balanced")
def _(spark, sf_dir):
    return assign_groups(build_frequency_index(ENCODINGS["order_brand"](spark, sf_dir), COUNT(30)), 7, "balanced").df.select("item", "gid", "support")


@query("paths_order_brand", f"WITH {o.base_ctes('order_brand', COUNT(30))} SELECT tid, string_agg(CAST(rank AS VARCHAR), ' ' ORDER BY rank) AS path, count(*) AS length FROM e GROUP BY tid")
def _(spark, sf_dir):
    long = ENCODINGS["order_brand"](spark, sf_dir)
    paths = encode_paths(long, build_frequency_index(long, COUNT(30)))
    return paths.select("tid", F.array_join(F.col("path").cast("array<string>"), " ").alias("path"), F.size("path").cast("long").alias("length"))


for _enc, _m, _q, _policy in (("order_brand", COUNT(30), 5, "round_robin"), ("doc_word", RATIO(40, 100), 4, "contiguous"), ("order_size", COUNT(3), 2, "round_robin")):
    register_query(
        "shards_toy" if _enc == "order_size" else f"shards_{_enc}",
        lambda s, d, e=_enc, m=_m, q=_q, p=_policy: w.top_trees(s, d, e, m, q, p)[1].select("gid", F.array_join(F.col("path").cast("array<string>"), " ").alias("path"), "w"),
        f"WITH {o.shard_ctes(_enc, _m, _q, _policy)} SELECT gid, array_to_string(path, ' ') AS path, w FROM s",
    )

STAT_COLUMNS = "gid, depth, depth_kept, cells, weight, header_size, header_kept, nodes, path_depth"
for _enc, _m, _q in (("doc_word", RATIO(30, 100), None), ("order_part", COUNT(15), 50), ("page_link", COUNT(3), 50)):

    def _stats(s, d, e=_enc, m=_m, q=_q):
        index, top = w.top_trees(s, d, e, m, q)
        return load.tree_stats(top, index.min_count).select(*STAT_COLUMNS.split(", "))

    register_query(f"tree_stats_{_enc}", _stats, f"WITH {o.stats_ctes(_enc, _m, _q)} SELECT {STAT_COLUMNS} FROM st")

register_query(
    "depth_summary",
    w.w_depth_summary,
    " UNION ALL ".join(
        f"(WITH {o.stats_ctes(e, m, 50)} SELECT '{e}' AS enc, min(depth) AS min_depth, round(avg(depth), 6) AS mean_depth, median(depth) AS median_depth, max(depth) AS max_depth, count(*) AS trees FROM st)"
        for e, m in (("doc_word", RATIO(5, 100)), ("order_part", COUNT(15)), ("page_link", COUNT(3)))
    ),
)


@query("choose_delta_doc_word", f"WITH {o.stats_ctes('doc_word', RATIO(30, 100), None)} SELECT greatest(1, CAST(floor(median(depth_kept)) AS BIGINT)) AS delta FROM st")
def _(spark, sf_dir):
    index, top = w.top_trees(spark, sf_dir, "doc_word", RATIO(30, 100), None)
    return spark.createDataFrame([(load.choose_delta(load.tree_stats(top, index.min_count, nodes=False)),)], "delta long")


@query("path_depth_zero_share", f"WITH {o.stats_ctes('doc_word', RATIO(30, 100), None)} SELECT round(avg(CASE WHEN path_depth = 0 THEN 1.0 ELSE 0.0 END), 6) AS share FROM st")
def _(spark, sf_dir):
    index, top = w.top_trees(spark, sf_dir, "doc_word", RATIO(30, 100), None)
    return load.tree_stats(top, index.min_count).agg(F.round(F.avg((F.col("path_depth") == 0).cast("double")), 6).alias("share"))


@query("depth_le_header", "SELECT CAST(0 AS BIGINT) AS violations")
def _(spark, sf_dir):
    index, top = w.top_trees(spark, sf_dir, "doc_word", RATIO(30, 100), 20)
    return load.tree_stats(top, index.min_count, nodes=False).where("depth > header_size or depth_kept > header_kept").agg(F.count("*").alias("violations"))


@query("replication_doc_word", f"WITH {o.shard_ctes('doc_word', RATIO(30, 100), 10)}, i AS (SELECT count(*) AS cells_in FROM e), x AS (SELECT CAST(sum(len(path) * w) AS BIGINT) AS cells_out, count(DISTINCT gid) AS shards FROM s) SELECT * FROM i, x")
def _(spark, sf_dir):
    long = ENCODINGS["doc_word"](spark, sf_dir)
    index = assign_groups(build_frequency_index(long, RATIO(30, 100)), 10)
    return shards.replication(encode_paths(long, index), index)


# miners

_TOY = COUNT(3)
for _name, _enc, _method, _options in (("seq_growth_toy", "order_size", "sequential", {}), ("sharded_toy", "order_size", "sharded", {"q": 2}), ("recursive_toy", "toy", "recursive", {"q": 1, "delta": 2})):
    register_query(_name, lambda s, d, e=_enc, m=_method, x=_options: flat(mine(ENCODINGS[e](s, d), _TOY, m, **x)), o.patterns_sql(_enc, _TOY))

for _enc, _m in (("order_type", COUNT(50)), ("user_day", COUNT(30))):
    register_query(f"seq_growth_{_enc}", lambda s, d, e=_enc, m=_m: flat(mine(ENCODINGS[e](s, d), m, "sequential")), o.patterns_sql(_enc, _m))
    register_query(f"brute_force_{_enc}", lambda s, d, e=_enc, m=_m: flat(mine(ENCODINGS[e](s, d), m, "enumerate")), o.patterns_sql(_enc, _m))

SETS = {"order_brand": COUNT(30), "page_link": COUNT(3), "cust_brand": COUNT(700), "doc_word": RATIO(40, 100), "user_hour": COUNT(30), "emb_dim": COUNT(60), "cust_part": COUNT(40)}
for _enc, _m in SETS.items():
    register_query(f"sharded_{_enc}", lambda s, d, e=_enc, m=_m: flat(mine(ENCODINGS[e](s, d), m, "sharded", q=8)), o.patterns_sql(_enc, _m))
    register_query(f"recursive_{_enc}", lambda s, d, e=_enc, m=_m: flat(mine(ENCODINGS[e](s, d), m, "recursive", q=8)), o.patterns_sql(_enc, _m))

VARIANTS = {
    "replay": {"rebuild": "replay", "delta": 3},
    "materialise": {"rebuild": "materialise", "delta": 3},
    "relational": {"delta": 0},
    "light_only": {"delta": 10**6},
    "depth_rule": {"heavy_rule": "depth", "delta": 4},
    "header_rule": {"heavy_rule": "header", "delta": 8},
    "either_rule": {"heavy_rule": "depth_or_header", "delta": 6},
    "estimate_rule": {"heavy_rule": "estimate", "delta": 5},
    "no_prune": {"prune": "none", "local_filter": False, "delta": 4},
    "fixpoint": {"prune": "fixpoint", "delta": 4},
    "budget": {"kernel_budget": 5, "delta": 20},
    "per_shard": {"schedule": "per_shard", "delta": 8, "q": 3},
    "contiguous": {"groups": "contiguous", "delta": 4},
    "balanced": {"groups": "balanced", "delta": 4},
    "pair": {"keying": "pair", "delta": 4},
    "plan": {"decide": "plan", "delta": 4},
    "outliers": {"delta_quantile": 0.9},
}


def _customers(spark, sf_dir):
    """``cust_brand``, joined once, equal transactions counted."""
    return cust_brand_bits(spark, sf_dir)


for _name, _options in VARIANTS.items():
    register_query(f"recursive_{_name}_cust_brand", lambda s, d, x=_options: flat(mine(_customers(s, d), COUNT(800), "recursive", **({"q": 6} | x))), o.patterns_sql("cust_brand", COUNT(800)))


@query("recursive_max_len_cust_brand", f"SELECT * FROM ({o.patterns_sql('cust_brand', COUNT(700))}) WHERE n_items <= 2")
def _(spark, sf_dir):
    return flat(mine(ENCODINGS["cust_brand"](spark, sf_dir), COUNT(700), "recursive", q=6, max_len=2, delta=5))


@query("apriori_order_supp", o.patterns_sql("order_supp", COUNT(30)))
def _(spark, sf_dir):
    return flat(mine(ENCODINGS["order_supp"](spark, sf_dir), COUNT(30), "apriori"))


@query("eclat_page_link", o.patterns_sql("page_link", COUNT(3)))
def _(spark, sf_dir):
    return flat(mine(ENCODINGS["page_link"](spark, sf_dir), COUNT(3), "eclat"))


@query("eclat_bitmaps_order_brand", o.patterns_sql("order_brand", COUNT(30)))
def _(spark, sf_dir):
    long = stored(ENCODINGS["order_brand"](spark, sf_dir), shared_path(spark, "transactions"))  # joined once
    return flat(baselines.eclat_bitmaps(long, COUNT(30)))


# filters of the input: dates, segments, quality labels, buckets of numbers
for _enc, _m in (("order_brand_dated", COUNT(8)), ("cust_brand_segment", COUNT(150)), ("doc_word_quality", RATIO(45, 100)), ("order_bucket", RATIO(10, 100))):
    register_query(f"filtered_{_enc}", lambda s, d, e=_enc, m=_m: flat(mine(ENCODINGS[e](s, d), m, "recursive", q=4)), o.patterns_sql(_enc, _m))


# the pruned form of the sharded method, which the compared system has, and more reducers than shards
for _prune in ("none", "items", "fixpoint"):
    register_query(f"sharded_prune_{_prune}_cust_brand", lambda s, d, p=_prune: flat(mine(ENCODINGS["cust_brand"](s, d), COUNT(800), "sharded", q=6, prune=p)), o.patterns_sql("cust_brand", COUNT(800)))


@query("ml_fpgrowth_order_brand", o.patterns_sql("order_brand", COUNT(30)))
def _(spark, sf_dir):
    return flat(mine(ENCODINGS["order_brand"](spark, sf_dir), COUNT(30), "builtin"))


for _name, _enc, _m, _method, _options in (
    ("topk_containing_order_brand", "order_brand", COUNT(30), "recursive", {"k": 5, "q": 5}),
    ("topk_rarest_order_brand", "order_brand", COUNT(30), "sharded", {"k": 5, "q": 5, "scope": "rarest"}),
    ("topk_doc_word", "doc_word", RATIO(40, 100), "recursive", {"k": 5, "q": 5}),
    ("topk_heap_prune_order_brand", "order_brand", COUNT(30), "sharded", {"k": 5, "q": 5, "heap_prune": True}),
    ("topk_fifty_order_brand", "order_brand", COUNT(60), "sharded", {"k": 50}),
):
    register_query(_name, lambda s, d, e=_enc, m=_m, t=_method, x=_options: mine(ENCODINGS[e](s, d), m, t, **x), o.topk_sql(_enc, _m, _options["k"], _options.get("scope", "containing")))


@query(
    "pair_support_order_part",
    f"WITH t AS ({ENCODING_SQL['order_part']}) SELECT a.item || '|' || b.item AS pattern, count(*) AS support FROM t a JOIN t b ON a.tid = b.tid AND a.item < b.item GROUP BY 1 HAVING count(*) >= 2",
)
def _(spark, sf_dir):
    t = ENCODINGS["order_part"](spark, sf_dir)
    pairs = t.withColumnRenamed("item", "x").join(t.withColumnRenamed("item", "y"), "tid").where("x < y")
    return pairs.groupBy(F.concat_ws("|", "x", "y").alias("pattern")).agg(F.count("*").alias("support")).where("support >= 2")


# load, generations, sweeps

_COSTS = f"""WITH RECURSIVE {o.stats_ctes('doc_word', RATIO(40, 100), None)},
v AS MATERIALIZED (SELECT item, list(tid) AS tids FROM t JOIN f USING (item) GROUP BY item),
r AS (SELECT [item] AS items, item AS last, tids FROM v UNION ALL SELECT list_append(r.items, v.item), v.item, list_intersect(r.tids, v.tids) FROM r JOIN v ON v.item > r.last WHERE len(list_intersect(r.tids, v.tids)) >= (SELECT least FROM m)),
owned AS (SELECT gid, count(*) AS cost FROM (SELECT max(f.rank) AS gid, items FROM (SELECT items, unnest(items) AS item FROM r) JOIN f USING (item) GROUP BY items) GROUP BY gid),
c AS MATERIALIZED (SELECT st.*, coalesce(cost, 0) AS cost FROM st LEFT JOIN owned USING (gid))"""
register_query(
    "gain_curve_doc_word",
    lambda s, d: w.w_gain_curve(s, d, "doc_word", RATIO(40, 100)),
    _COSTS + " " + " UNION ALL ".join(o.gain_sql("c", c, n) for c, n in [("cost", "ideal"), *[(p, p) for p in w.PREDICTORS]]),
)


_GAINS = " UNION ALL ".join(o.gain_sql("c", c, n) for c, n in [("cost", "ideal"), *[(p, p) for p in w.PREDICTORS]])


@query("gain_gap_doc_word", f"{_COSTS}, g AS MATERIALIZED ({_GAINS}) SELECT predictor, round(avg(best - share), 4) AS gap FROM g JOIN (SELECT decile, share AS best FROM g WHERE predictor = 'ideal') USING (decile) GROUP BY predictor")
def _(spark, sf_dir):
    """Mean distance below the ideal curve: depth and header size over frequent items predict best."""
    curve = stored(w.w_gain_curve(spark, sf_dir, "doc_word", RATIO(40, 100)), shared_path(spark, "gain"))
    return load.gain_gaps(curve).select("predictor", F.round("gap", 4).alias("gap"))


@query("rank_correlation_doc_word", f"{_COSTS}, k AS (SELECT rank() OVER (ORDER BY cost) AS cost, {', '.join(f'rank() OVER (ORDER BY {p}) AS {p}' for p in w.PREDICTORS)} FROM c) " + " UNION ALL ".join(f"SELECT '{p}' AS predictor, round(corr(cost, {p}), 4) AS correlation FROM k" for p in w.PREDICTORS))
def _(spark, sf_dir):
    costs = w.shard_costs(spark, sf_dir, "doc_word", RATIO(40, 100), None)
    return load.rank_correlations(costs, "cost", w.PREDICTORS)


@query("generations_toy", "SELECT * FROM (VALUES (0, 1, 1, 0, 6, 1), (1, 4, 2, 2, 5, 2), (2, 3, 1, 2, 2, 1), (3, 1, 0, 1, 0, 0)) v(gen, tasks, heavy, light, child_rows, child_jobs)")
def _(spark, sf_dir):
    return w.w_generations(spark, sf_dir, "toy", (COUNT(3),), q=1, delta=2).drop("min_count")


# the full grids: ten thresholds of the long set, of the orders and of the pages, at a fixed delta
for _name, _enc, _ms, _q, _delta in (
    ("generations_long", "doc_word", w.SWEEP_LONG[:7], 8, 6),
    ("generations_orders", "order_brand", tuple(COUNT(n) for n in range(120, 20, -10)), 8, 4),
    ("generations_short", "page_link", w.SWEEP_PAGES, 8, 4),
):
    register_query(_name, lambda s, d, e=_enc, m=_ms, q=_q, x=_delta: w.w_generations(s, d, e, m, q, x), o.generations_sql(_enc, _ms, _q, _delta))


@query("child_jobs_cust_brand", f"SELECT min_count, gen + 1 AS gen, child_jobs, child_rows FROM ({o.generations_sql('cust_brand', (COUNT(800),), 6, 4)}) WHERE child_jobs > 0".replace("SELECT min_count, gen + 1", "SELECT CAST(gen + 1 AS INTEGER)"))
def _(spark, sf_dir):
    return metrics.child_jobs(w.w_generations(spark, sf_dir, "cust_brand", (COUNT(800),), 6, 4))


@query("child_jobs_by_task_cust_brand", f"WITH RECURSIVE {o.generation_ctes('cust_brand', COUNT(800), 6, 4)} SELECT gen, shards AS child_jobs FROM glog WHERE shards > 0")
def _(spark, sf_dir):
    """Later generations start one child job per shard that wrote records, however many trees were heavy."""
    miner = RecursiveMiner(MineConfig(COUNT(800), q=6, delta=4))
    miner.raw(_customers(spark, sf_dir))
    return miner.child_jobs_by_task()


#: Ranks written for the children: materialised paths, or names of one more item each.
_WRITTEN = f"""WITH RECURSIVE {o.generation_ctes('cust_brand', COUNT(800), 6, 4)}
SELECT 'replay' AS rebuild, CAST(sum(len(items)) AS BIGINT) AS child_cells FROM tasklog WHERE gen > 0
UNION ALL SELECT 'materialise', CAST(sum(n) AS BIGINT) FROM (SELECT items, sum(len(path)) AS n FROM (
  SELECT DISTINCT items, list_sort(list(rank)) AS path FROM (SELECT k.items, k.tid, x.items[-1] AS rank FROM (SELECT t.items, unnest(tids) AS tid FROM tasklog t JOIN ext ON ext.items = t.items) k
    JOIN (SELECT items, unnest(tids) AS tid FROM ext) x ON x.tid = k.tid AND len(x.items) = len(k.items) + 1 AND x.items[:-2] = k.items) GROUP BY items, tid) GROUP BY items)"""


@query("child_cells_cust_brand", _WRITTEN)
def _(spark, sf_dir):
    long = _customers(spark, sf_dir)
    out = None
    for way in ("replay", "materialise"):
        miner = RecursiveMiner(MineConfig(COUNT(800), q=6, delta=4, rebuild=way))
        miner.raw(long)
        one = miner.written().agg(F.sum("child_cells").alias("child_cells")).select(F.lit(way).alias("rebuild"), "child_cells")
        out = one if out is None else out.unionByName(one)
    return out


@query("pair_duplicates_cust_brand", f"WITH RECURSIVE {o.pattern_ctes('cust_brand', COUNT(800))} SELECT count(*) AS patterns FROM p")
def _(spark, sf_dir):
    miner = RecursiveMiner(MineConfig(COUNT(800), q=6, delta=4, keying="pair", log="none"))
    miner.count(_customers(spark, sf_dir))
    return miner.duplicates().select("patterns")


_PIVOT = ", ".join(f'max(child_jobs) FILTER (gen = {g}) AS "{g}"' for g in range(4))


@query("genlog_pivot_page_link", f"SELECT min_count, {_PIVOT} FROM ({o.generations_sql('page_link', (COUNT(6), COUNT(3)), 8, 3)}) GROUP BY min_count")
def _(spark, sf_dir):
    log = w.w_generations(spark, sf_dir, "page_link", (COUNT(6), COUNT(3)), 8, 3)
    return log.groupBy("min_count").pivot("gen", [0, 1, 2, 3]).agg(F.sum("child_jobs"))


def _count_sql(enc: str, m: MinSup) -> str:
    """(min_count, patterns, longest); of orders by parts, whose patterns are short, by joins up to length four."""
    if enc != "order_part":
        return f"(WITH RECURSIVE {o.pattern_ctes(enc, m)} SELECT CAST((SELECT least FROM m) AS INTEGER) AS min_count, count(*) AS patterns, coalesce(max(n_items), 0) AS longest FROM p)"
    return f"""(WITH t AS ({ENCODING_SQL[enc]}), one AS (SELECT item FROM t GROUP BY item HAVING count(*) >= {m.n}), k AS (SELECT tid, item FROM t JOIN one USING (item)),
      two AS (SELECT a.item AS x, b.item AS y FROM k a JOIN k b ON a.tid = b.tid AND a.item < b.item GROUP BY ALL HAVING count(*) >= {m.n}),
      three AS (SELECT a.item AS x, b.item AS y, c.item AS z FROM two JOIN k a ON a.item = x JOIN k b ON b.item = y AND b.tid = a.tid JOIN k c ON c.tid = a.tid AND c.item > y GROUP BY ALL HAVING count(*) >= {m.n}),
      four AS (SELECT a.item AS x FROM three JOIN k a ON a.item = x JOIN k b ON b.item = y AND b.tid = a.tid JOIN k c ON c.tid = a.tid AND c.item = z JOIN k d ON d.tid = a.tid AND d.item > z GROUP BY a.item, b.item, c.item, d.item HAVING count(*) >= {m.n})
      SELECT {m.n} AS min_count, (SELECT count(*) FROM one) + (SELECT count(*) FROM two) + (SELECT count(*) FROM three) + (SELECT count(*) FROM four) AS patterns,
        CASE WHEN (SELECT count(*) FROM four) > 0 THEN 4 WHEN (SELECT count(*) FROM three) > 0 THEN 3 WHEN (SELECT count(*) FROM two) > 0 THEN 2 ELSE 1 END AS longest)"""


for _enc, _ms in (("doc_word", w.SWEEP_LONG), ("order_part", w.SWEEP_ORDERS), ("page_link", w.SWEEP_PAGES)):
    register_query(f"sweep_counts_{_enc}", lambda s, d, e=_enc, m=_ms: w.w_sweep_counts(s, d, e, m), " UNION ALL ".join(_count_sql(_enc, m) for m in _ms))

for _name, _each in (("fixed", False), ("per_support", True)):
    _ms = (RATIO(60, 100), RATIO(50, 100), RATIO(45, 100), RATIO(40, 100))
    register_query(
        f"sweep_methods_{_name}_doc_word",
        lambda s, d, m=_ms, x=_each: w.w_sweep_rows(s, d, "doc_word", m, x, q=8, k=5),
        " UNION ALL ".join(f"(SELECT 'doc_word' AS enc, (WITH RECURSIVE {o.pattern_ctes('doc_word', m)} SELECT CAST(least AS INTEGER) FROM m) AS minsup, count(*) AS rows, CAST(1 AS BIGINT) AS results FROM ({o.topk_sql('doc_word', m, 5)}))" for m in _ms),
    )
_DELTAS = (2, 3, 5, 8, 12, 10**6)
register_query(
    "delta_sweep_cust_brand",
    lambda s, d: w.w_delta_sweep(s, d, "cust_brand", COUNT(800), _DELTAS, 6),
    " UNION ALL ".join(
        f"(WITH RECURSIVE {o.generation_ctes('cust_brand', COUNT(800), 6, x)} SELECT CAST({x} AS BIGINT) AS delta, count(*) AS generations, CAST(sum(child_rows) AS BIGINT) AS child_rows, CAST(sum(tasks) AS BIGINT) AS tasks, CAST(sum(heavy) AS BIGINT) AS heavy, (SELECT count(*) FROM ext) AS patterns FROM glog)"
        for x in _DELTAS
    ),
)
register_query("delta_sweep_doc_word", lambda s, d: w.w_delta_sweep(s, d, "doc_word", RATIO(40, 100), (3, 5, 8, 12, 20, 10**6), 16), " UNION ALL ".join(
    f"(WITH RECURSIVE {o.generation_ctes('doc_word', RATIO(40, 100), 16, x)} SELECT CAST({x} AS BIGINT) AS delta, count(*) AS generations, CAST(sum(child_rows) AS BIGINT) AS child_rows, CAST(sum(tasks) AS BIGINT) AS tasks, CAST(sum(heavy) AS BIGINT) AS heavy, (SELECT count(*) FROM ext) AS patterns FROM glog)"
    for x in (3, 5, 8, 12, 20, 10**6)
))
register_query("group_sweep_doc_word", lambda s, d: w.w_group_sweep(s, d, "doc_word", RATIO(40, 100), (1, 10, 50)).select("q", "tasks", "longest", "median", "total"))
register_query(
    "shape_vs_size",
    w.w_shape_vs_size,
    " UNION ALL ".join(
        f"(SELECT '{e}' AS enc, n AS records, patterns, round(patterns * 1000 / n, 6) AS per_1000 FROM {_count_sql(e, m)}, (SELECT count(DISTINCT tid) AS n FROM ({ENCODING_SQL[e]})))"
        for e, m in (("doc_word", RATIO(30, 100)), ("order_part", COUNT(2)))
    ),
)
register_query("box_stats_tasks", lambda s, d: w.w_box(s, d, "page_link", COUNT(3), 8, 3, "calls"))
@query(
    "box_stats_literal",
    """WITH x AS (SELECT CAST(l_linenumber AS INTEGER) AS gen, floor(l_extendedprice / 1000) AS seconds FROM lineitem),
    q AS (SELECT gen, CAST(quantile_cont(seconds, 0.25) AS DOUBLE) AS q1, CAST(median(seconds) AS DOUBLE) AS median, CAST(quantile_cont(seconds, 0.75) AS DOUBLE) AS q3 FROM x GROUP BY gen),
    j AS (SELECT *, CAST(seconds AS DOUBLE) AS s, seconds BETWEEN q1 - 1.5 * (q3 - q1) AND q3 + 1.5 * (q3 - q1) AS inside FROM x JOIN q USING (gen))
    SELECT gen, q1, median, q3, min(s) AS min, max(s) AS max, min(s) FILTER (inside) AS whisker_low, max(s) FILTER (inside) AS whisker_high, count(*) FILTER (NOT inside) AS outliers, count(*) AS n FROM j GROUP BY gen, q1, median, q3""",
)
def _(spark, sf_dir):
    """Prices of the lines, in thousands, by their place in the order."""
    lines = read(spark, sf_dir, "lineitem", ["l_linenumber", "l_extendedprice"])
    return metrics.box_stats(lines.select(F.col("l_linenumber").cast("int").alias("gen"), F.floor(F.col("l_extendedprice") / 1000).cast("double").alias("seconds")), "seconds", ["gen"])


@query(
    "speedup_literal",
    """WITH x AS (SELECT l_linestatus AS enc, CAST(l_linenumber AS INTEGER) AS minsup, CAST(sum(l_quantity) FILTER (l_returnflag = 'N') AS DOUBLE) AS base, CAST(sum(l_quantity) FILTER (l_returnflag = 'R') AS DOUBLE) AS new
      FROM lineitem GROUP BY ALL)
    SELECT enc, minsup, round(1 - new / base, 6) AS reduction, round(base / new, 6) AS ratio FROM x WHERE base IS NOT NULL AND new IS NOT NULL""",
)
def _(spark, sf_dir):
    """Quantities kept and returned, by status and place in the order, in place of run times."""
    lines = read(spark, sf_dir, "lineitem", ["l_linestatus", "l_linenumber", "l_returnflag", "l_quantity"]).where("l_returnflag in ('N', 'R')")
    method = F.when(F.col("l_returnflag") == "N", "sharded").otherwise("recursive").alias("method")
    times = lines.groupBy(F.col("l_linestatus").alias("enc"), F.col("l_linenumber").cast("int").alias("minsup"), method).agg(F.sum("l_quantity").cast("double").alias("seconds"))
    return metrics.speedup(times)


@query("compare_methods_order_brand", f"WITH RECURSIVE {o.pattern_ctes('order_brand', COUNT(60))} SELECT CAST(0 AS BIGINT) AS missing, CAST(0 AS BIGINT) AS extra, CAST(0 AS BIGINT) AS wrong_support, count(*) AS equal FROM p")
def _(spark, sf_dir):
    long = stored(ENCODINGS["order_brand"](spark, sf_dir), shared_path(spark, "transactions"))
    return metrics.compare(mine(long, COUNT(60), "sharded", q=5), mine(long, COUNT(60), "recursive", q=5, delta=3))


# rules and condensed forms

_OB = o.pattern_ctes("order_brand", COUNT(60))
_PART = "(SELECT items, support, unnest(items) AS dropped FROM p WHERE n_items > 1)"


def _brands(spark, sf_dir):
    found, miner = w.published(spark, sf_dir, "order_brand", COUNT(60), q=5)
    return stored(found, shared_path(spark, "patterns")), miner.index.n_txn


@query(
    "rules_order_brand",
    f"""WITH RECURSIVE {_OB}, x AS (SELECT array_to_string(list_filter(items, lambda i: i <> dropped), '|') AS antecedent, dropped AS consequent, support FROM {_PART})
    SELECT antecedent, consequent, x.support, round(x.support / l.support, 6) AS confidence, round(x.support / l.support * (SELECT n FROM n) / r.support, 6) AS lift FROM x JOIN p l ON l.pattern = antecedent JOIN p r ON r.pattern = consequent WHERE round(x.support / l.support, 6) >= 0.05""",
)
def _(spark, sf_dir):
    found, n = _brands(spark, sf_dir)
    return rules.association_rules(found, n, 0.05)


@query("maximal_order_brand", f"WITH RECURSIVE {_OB}, x AS (SELECT DISTINCT array_to_string(list_filter(items, lambda i: i <> dropped), '|') AS pattern FROM {_PART}) SELECT pattern, n_items, support FROM p WHERE pattern NOT IN (SELECT pattern FROM x)")
def _(spark, sf_dir):
    return flat(rules.maximal(_brands(spark, sf_dir)[0]))


@query(
    "closed_page_link",
    f"""WITH RECURSIVE {o.pattern_ctes('page_link', COUNT(3))}, x AS (SELECT DISTINCT array_to_string(list_filter(items, lambda i: i <> dropped), '|') AS pattern, support FROM {_PART})
    SELECT pattern, n_items, support FROM p WHERE NOT EXISTS (SELECT 1 FROM x WHERE x.pattern = p.pattern AND x.support = p.support)""",
)
def _(spark, sf_dir):
    return flat(rules.closed(w.published(spark, sf_dir, "page_link", COUNT(3), q=5)[0]))


@query("constrained_order_brand", f"WITH RECURSIVE {_OB} SELECT pattern, n_items, support FROM p WHERE list_contains(items, 'Brand#11') AND NOT list_contains(items, 'Brand#12') AND n_items >= 2")
def _(spark, sf_dir):
    return flat(rules.constrained(_brands(spark, sf_dir)[0], ["Brand#11"], ["Brand#12"], 2))


# slices, joins, sets

_SALES = "SELECT r_name, n_name, c_mktsegment, p_brand AS item, o_orderkey FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN nation ON c_nationkey = n_nationkey JOIN region ON n_regionkey = r_regionkey JOIN part ON l_partkey = p_partkey"


def _sales(spark, sf_dir):
    lines = read(spark, sf_dir, "lineitem", ["l_orderkey", "l_partkey"])
    orders = read(spark, sf_dir, "orders", ["o_orderkey", "o_custkey"])
    customers = read(spark, sf_dir, "customer", ["c_custkey", "c_nationkey", "c_mktsegment"])
    nations = F.broadcast(read(spark, sf_dir, "nation", ["n_nationkey", "n_name", "n_regionkey"]))
    regions = F.broadcast(read(spark, sf_dir, "region", ["r_regionkey", "r_name"]))
    parts = read(spark, sf_dir, "part", ["p_partkey", "p_brand"])
    joined = lines.join(orders, F.col("l_orderkey") == F.col("o_orderkey")).join(customers, F.col("o_custkey") == F.col("c_custkey"))
    joined = joined.join(nations, F.col("c_nationkey") == F.col("n_nationkey")).join(regions, F.col("n_regionkey") == F.col("r_regionkey")).join(parts, F.col("l_partkey") == F.col("p_partkey"))
    return joined.select("r_name", "n_name", "c_mktsegment", F.col("p_brand").alias("item"), "o_orderkey")


_MEASURES = "count(DISTINCT o_orderkey) AS support"
for _kind, _clause in (("rollup", "ROLLUP (r_name, n_name, item)"), ("cube", "CUBE (r_name, c_mktsegment, item)"), ("grouping_sets", "GROUPING SETS ((r_name, item), (c_mktsegment, item), (item))")):
    _cols = [c for c in ("r_name", "n_name", "c_mktsegment", "item") if c in _clause]

    def _slices(spark, sf_dir, kind=_kind, cols=_cols):
        sales = _sales(spark, sf_dir)
        if kind == "rollup":
            grouped = sales.rollup(*cols)
        elif kind == "cube":
            grouped = sales.cube(*cols)
        else:
            grouped = sales.groupingSets([[F.col("r_name"), F.col("item")], [F.col("c_mktsegment"), F.col("item")], [F.col("item")]], *[F.col(c) for c in cols])
        return grouped.agg(F.countDistinct("o_orderkey").alias("support")).select(*cols, "support")

    register_query(f"slice_support_{_kind}", _slices, f"SELECT {', '.join(_cols)}, {_MEASURES} FROM ({_SALES}) GROUP BY {_clause}")


def _words_of(spark, sf_dir, condition: str, least: int = 20):
    docs = read(spark, sf_dir, "documents", ["doc_id", "text", "lang"]).where(condition)
    long = from_array(docs, "doc_id", F.split(F.lower("text"), r"[^\p{L}\p{N}]+"))
    return long.groupBy("item").agg(F.count("*").alias("n")).where(F.col("n") >= least).select("item")


def _words_sql(condition: str, least: int = 20) -> str:
    return rf"SELECT item FROM (SELECT DISTINCT doc_id, unnest(regexp_split_to_array(lower(text), '[^\p{{L}}\p{{N}}]+')) AS item FROM documents WHERE {condition}) WHERE item <> '' GROUP BY item HAVING count(*) >= {least}"


register_query("emerging_items", lambda s, d: _words_of(s, d, "lang = 'en'").exceptAll(_words_of(s, d, "lang = 'de'")), f"({_words_sql(chr(39).join(['lang = ', 'en', '']))}) EXCEPT ({_words_sql(chr(39).join(['lang = ', 'de', '']))})")
register_query("shared_items", lambda s, d: _words_of(s, d, "lang = 'fr'", 5).intersect(_words_of(s, d, "lang = 'es'", 5)), f"({_words_sql(chr(39).join(['lang = ', 'fr', '']), 5)}) INTERSECT ({_words_sql(chr(39).join(['lang = ', 'es', '']), 5)})")


@query("semi_txn", f"WITH t AS ({ENCODING_SQL['order_brand']}) SELECT tid, count(*) AS items FROM t WHERE tid IN (SELECT tid FROM t WHERE item = 'Brand#11') GROUP BY tid")
def _(spark, sf_dir):
    t = ENCODINGS["order_brand"](spark, sf_dir)
    return t.join(t.where("item = 'Brand#11'").select("tid"), "tid", "left_semi").groupBy("tid").agg(F.count("*").alias("items"))


@query("anti_txn", "SELECT c_custkey, c_name FROM customer WHERE c_custkey NOT IN (SELECT o_custkey FROM orders WHERE o_totalprice > 150000)")
def _(spark, sf_dir):
    orders = read(spark, sf_dir, "orders", ["o_custkey", "o_totalprice"]).where("o_totalprice > 150000")
    customers = read(spark, sf_dir, "customer", ["c_custkey", "c_name"])
    return customers.join(orders, F.col("c_custkey") == F.col("o_custkey"), "left_anti")


@query("outer_customers", "SELECT c_custkey, count(o_orderkey) AS baskets FROM customer LEFT JOIN orders ON c_custkey = o_custkey GROUP BY c_custkey")
def _(spark, sf_dir):
    orders = read(spark, sf_dir, "orders", ["o_custkey", "o_orderkey"]).groupBy("o_custkey").agg(F.count("*").alias("n"))
    customers = read(spark, sf_dir, "customer", ["c_custkey"])
    return customers.join(orders, F.col("c_custkey") == F.col("o_custkey"), "left").select("c_custkey", F.coalesce("n", F.lit(0)).alias("baskets"))


@query(
    "asof_event",
    """SELECT b.event_id, max(a.ts) AS last_ts, CAST(arg_max(a.event_id, (a.ts, a.event_id)) AS BIGINT) AS last_event FROM events b JOIN events a
    ON a.user_id = b.user_id AND a.event_type <> 'purchase' AND a.ts <= b.ts WHERE b.event_type = 'purchase' GROUP BY b.event_id""",
)
def _(spark, sf_dir):
    """Last other event of the user before each purchase: one window over users, no range join."""
    ev = read(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type"])
    other = F.when(F.col("event_type") != "purchase", F.struct("ts", "event_id"))
    upto = Window.partitionBy("user_id").orderBy("ts").rangeBetween(Window.unboundedPreceding, Window.currentRow)
    seen = ev.withColumn("last", F.max(other).over(upto)).where("event_type = 'purchase' and last is not null")
    return seen.select("event_id", F.col("last.ts").alias("last_ts"), F.col("last.event_id").alias("last_event"))


@query("interval_events", "SELECT a.event_id AS purchase, count(*) AS nearby FROM events a JOIN events b ON a.user_id = b.user_id AND b.ts BETWEEN a.ts - INTERVAL 2 HOUR AND a.ts AND b.event_id <> a.event_id WHERE a.event_type = 'purchase' GROUP BY a.event_id")
def _(spark, sf_dir):
    ev = read(spark, sf_dir, "events", ["event_id", "user_id", "ts", "event_type"])
    a = ev.where("event_type = 'purchase'").select(F.col("event_id").alias("purchase"), "user_id", F.col("ts").alias("at"))
    near = a.join(ev, "user_id").where("ts between at - interval 2 hours and at and event_id <> purchase")
    return near.groupBy("purchase").agg(F.count("*").alias("nearby"))


@query("long_transactions", f"WITH t AS ({ENCODING_SQL['order_brand']}) SELECT tid, count(*) AS items FROM t GROUP BY tid HAVING count(*) BETWEEN 6 AND 8")
def _(spark, sf_dir):
    return limit_lengths(ENCODINGS["order_brand"](spark, sf_dir), 6, 8).groupBy("tid").agg(F.count("*").alias("items"))


@query("support_ranks_order_brand", f"WITH {o.base_ctes('order_brand', COUNT(30))} SELECT item, CAST(rank() OVER s AS INTEGER) AS rnk, CAST(dense_rank() OVER s AS INTEGER) AS dense, support - lag(support) OVER (ORDER BY support DESC, item) AS drop_by, CAST(ntile(10) OVER (ORDER BY support DESC, item) AS INTEGER) AS decile, round(percent_rank() OVER s, 6) AS pr FROM f WINDOW s AS (ORDER BY support DESC)")
def _(spark, sf_dir):
    f = build_frequency_index(ENCODINGS["order_brand"](spark, sf_dir), COUNT(30)).df
    s, u = Window.partitionBy(F.lit(0)).orderBy(F.col("support").desc()), Window.partitionBy(F.lit(0)).orderBy(F.col("support").desc(), "item")
    return f.select("item", F.rank().over(s).alias("rnk"), F.dense_rank().over(s).alias("dense"), (F.col("support") - F.lag("support").over(u)).alias("drop_by"), F.ntile(10).over(u).alias("decile"), F.round(F.percent_rank().over(s), 6).alias("pr"))


@query("pattern_page", f"SELECT * FROM ({o.patterns_sql('order_brand', COUNT(100))}) ORDER BY support DESC, n_items, pattern LIMIT 10 OFFSET 20")
def _(spark, sf_dir):
    found = flat(mine(ENCODINGS["order_brand"](spark, sf_dir), COUNT(100), "sharded", q=5))
    return found.orderBy(F.col("support").desc(), "n_items", "pattern").offset(20).limit(10)


# functions

@query("json_items", "SELECT event_type, CAST(json_extract(props, '$.k') AS INTEGER) AS k, count(*) AS n FROM events GROUP BY ALL")
def _(spark, sf_dir):
    ev = read(spark, sf_dir, "events", ["event_type", "props"])
    return ev.withColumn("k", F.from_json("props", "k int")["k"]).groupBy("event_type", "k").agg(F.count("*").alias("n"))


@query("url_items", r"SELECT regexp_extract(url, '^https?://([^/:?#]+)', 1) AS host, count(*) AS n FROM pages GROUP BY 1")
def _(spark, sf_dir):
    return read(spark, sf_dir, "pages", ["url"]).groupBy(F.coalesce(F.parse_url("url", F.lit("HOST")), F.lit("")).alias("host")).agg(F.count("*").alias("n"))


@query("string_funcs", "SELECT p_brand, count(*) AS n, min(levenshtein(p_brand, 'Brand#11')) AS nearest, max(length(trim(p_name))) AS longest, min(instr(p_name, ' ')) AS first_gap FROM part GROUP BY p_brand")
def _(spark, sf_dir):
    p = read(spark, sf_dir, "part", ["p_brand", "p_name"])
    return p.groupBy("p_brand").agg(F.count("*").alias("n"), F.min(F.levenshtein("p_brand", F.lit("Brand#11"))).cast("long").alias("nearest"), F.max(F.length(F.trim("p_name"))).cast("long").alias("longest"), F.min(F.instr("p_name", " ")).cast("long").alias("first_gap"))


@query("date_funcs", "SELECT CAST(date_trunc('month', o_orderdate) AS DATE) AS month, count(*) AS n, min(date_diff('day', DATE '1992-01-01', CAST(o_orderdate AS DATE))) AS first_day, CAST(min(dayofweek(o_orderdate) + 1) AS BIGINT) AS dow FROM orders GROUP BY 1")
def _(spark, sf_dir):
    orders = read(spark, sf_dir, "orders", ["o_orderdate"])
    return orders.groupBy(F.to_date(F.date_trunc("month", "o_orderdate")).alias("month")).agg(F.count("*").alias("n"), F.min(F.date_diff(F.to_date("o_orderdate"), F.lit("1992-01-01").cast("date"))).cast("long").alias("first_day"), F.min(F.dayofweek("o_orderdate")).cast("long").alias("dow"))


@query("math_funcs", "SELECT CAST(k AS INTEGER) AS k, pow(2.0, k) - 1 AS bound, round(log2(k), 6) AS lg, CAST(ceil(k / 3.0) AS BIGINT) AS up FROM (SELECT DISTINCT CAST(l_quantity AS BIGINT) AS k FROM lineitem WHERE l_quantity >= 1)")
def _(spark, sf_dir):
    k = read(spark, sf_dir, "lineitem", ["l_quantity"]).where("l_quantity >= 1").select(F.col("l_quantity").cast("int").alias("k")).distinct()
    return k.select("k", pattern_bound(F.col("k")).alias("bound"), F.round(F.log2("k"), 6).alias("lg"), F.ceil(F.col("k") / 3.0).cast("long").alias("up"))


@query("map_funcs", f"WITH {o.base_ctes('order_type', COUNT(1))} SELECT item, CAST(rank AS INTEGER) AS rank FROM f WHERE rank < 3")
def _(spark, sf_dir):
    """Rank dictionary as a map and back."""
    f = build_frequency_index(ENCODINGS["order_type"](spark, sf_dir), COUNT(1)).df
    held = f.agg(F.map_from_entries(F.collect_list(F.struct("item", "rank"))).alias("ranks")).select(F.map_filter("ranks", lambda k, v: v < 3).alias("ranks"))
    return held.select(F.explode("ranks").alias("item", "rank"))


@query(
    "prefix_counts_toy",
    f"""WITH {o.base_ctes("order_size", COUNT(3))}, paths AS (SELECT DISTINCT list_sort(list(rank)) AS path FROM e GROUP BY tid)
    SELECT count(DISTINCT path[1:i]) AS nodes FROM (SELECT path, unnest(range(1, len(path) + 1)) AS i FROM paths)""",
)
def _(spark, sf_dir):
    long = ENCODINGS["order_size"](spark, sf_dir)
    paths = encode_paths(long, build_frequency_index(long, COUNT(3)))
    return paths.select(F.explode(path_prefixes(F.col("path"))).alias("prefix")).agg(F.countDistinct("prefix").alias("nodes"))


@query("udtf_grow_toy", o.patterns_sql("order_size", _TOY))
def _(spark, sf_dir):
    """The growth kernel as a table function over one partition per shard."""
    from patterngrow.operators.topk import publish

    register(spark)
    long = ENCODINGS["order_size"](spark, sf_dir)
    index = build_frequency_index(long, _TOY)
    weighted_paths(encode_paths(long, index)).select(F.lit(0).alias("gid"), "path", "w").createOrReplaceTempView("patterngrow_toy_paths")
    return flat(publish(spark.sql("SELECT pattern, support FROM grow_paths(3, TABLE(patterngrow_toy_paths) PARTITION BY gid)"), index))


@query("basket_round_trip", f"WITH t AS ({ENCODING_SQL['order_part']}) SELECT item, count(*) AS support FROM t GROUP BY item")
def _(spark, sf_dir):
    from patterngrow.operators.encode import transactions

    path = shared_path(spark, "baskets")
    write_basket_text(transactions(ENCODINGS["order_part"](spark, sf_dir)), path)
    return from_array(read_basket_text(spark, path), "tid", "items").groupBy("item").agg(F.count("*").alias("support"))


for _fmt in ("parquet", "orc", "json", "csv"):

    def _round(spark, sf_dir, fmt=_fmt):
        found = mine(ENCODINGS["order_brand"](spark, sf_dir), COUNT(100), "sharded", q=5).select("pattern", "n_items", "support")
        path = shared_path(spark, f"patterns-{fmt}")
        write_patterns(found, path, fmt)
        return read_patterns(spark, path, fmt, found.schema)

    register_query(f"pattern_sink_{_fmt}", _round, o.patterns_sql("order_brand", COUNT(100)))


# windows over event time, and the same as streams

_TUMBLING = "SELECT date_trunc('day', ts) AS start, event_type, count(*) AS support FROM events GROUP BY ALL"
_SLIDING = "SELECT date_trunc('hour', ts) - INTERVAL (k) HOUR AS start, event_type, count(*) AS support FROM events, (SELECT unnest(range(0, 6)) AS k) GROUP BY ALL"
_SESSION = """WITH a AS (SELECT *, CASE WHEN ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts) < INTERVAL 30 MINUTE THEN 0 ELSE 1 END AS fresh FROM events),
b AS (SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts ROWS UNBOUNDED PRECEDING) AS s FROM a)
SELECT min(ts) AS start, user_id, array_to_string(list_sort(list_distinct(list(event_type))), '|') AS pattern, count(*) AS n_events FROM b GROUP BY user_id, s"""


def _events(spark, sf_dir):
    return read(spark, sf_dir, "events", ["event_id", "ts", "user_id", "event_type"])


def _stream(spark, sf_dir, files: int = 4):
    from patterngrow.sources.tables import events_stream

    return events_stream(spark, supports.copy_as_files(spark, read(spark, sf_dir, "events"), files)).select("event_id", "ts", "user_id", "event_type")


register_query("window_support_tumbling", lambda s, d: supports.tumbling_support(_events(s, d)), _TUMBLING)
register_query("window_support_sliding", lambda s, d: supports.sliding_support(_events(s, d)), _SLIDING)
register_query("window_support_session", lambda s, d: supports.session_transactions(_events(s, d)), _SESSION)
register_query("stream_support_tumbling", lambda s, d: supports.run_available(supports.tumbling_support(_stream(s, d)), "complete"), _TUMBLING)
register_query("stream_support_sliding", lambda s, d: supports.run_available(supports.sliding_support(_stream(s, d)), "complete"), _SLIDING)
#: Sessions that the last watermark (ten minutes before the latest event) has closed; the others are still open.
_CLOSED = f"SELECT s.start, s.user_id, s.pattern, s.n_events FROM ({_SESSION.replace('count(*) AS n_events', 'count(*) AS n_events, max(ts) AS ended')}) s WHERE ended + INTERVAL 30 MINUTE <= (SELECT max(ts) FROM events) - INTERVAL 10 MINUTE"
register_query("stream_sessions_closed", lambda s, d: supports.run_available(supports.session_transactions(_stream(s, d))), _CLOSED)
register_query(
    "stream_mined_sessions",
    lambda s, d: supports.closed_session_supports(_stream(s, d)),
    f"""WITH c AS (SELECT string_split(pattern, '|') AS t FROM ({_CLOSED})),
subsets AS (SELECT array_to_string(list_filter(t, lambda x, i: (m >> (i - 1)) & 1 = 1), '|') AS pattern, bit_count(m::INTEGER) AS n_items FROM c, (SELECT unnest(range(1, 32)) AS m) WHERE m < (1 << len(t)))
SELECT pattern, CAST(n_items AS INTEGER) AS n_items, count(*) AS support FROM subsets GROUP BY ALL""",
)
register_query(
    "stream_static_join",
    lambda s, d: supports.run_available(
        supports.with_dimension(_stream(s, d), read(s, d, "customer", ["c_custkey", "c_mktsegment"]).select(F.col("c_custkey").alias("user_id"), F.col("c_mktsegment").alias("segment"))).groupBy("segment", "event_type").agg(F.count("*").alias("support")), "complete"
    ),
    "SELECT c_mktsegment AS segment, event_type, count(*) AS support FROM events JOIN customer ON user_id = c_custkey GROUP BY ALL",
)
register_query("stream_dedup", lambda s, d: supports.run_available(supports.deduplicated(_stream(s, d))).select("event_id", "user_id", "event_type"), "SELECT DISTINCT event_id, user_id, event_type FROM events")
register_query("stream_complete_support", lambda s, d: supports.run_available(supports.complete_support(_stream(s, d)), "complete"), "SELECT event_type, count(*) AS support FROM events GROUP BY 1")
register_query("stream_threshold_crossings", lambda s, d: supports.run_available(supports.threshold_crossings(_stream(s, d), 100)), "SELECT event_type, CAST(100 AS BIGINT) AS support FROM events GROUP BY 1 HAVING count(*) >= 100")


@query("moving_support_events", "WITH d AS (SELECT event_type, CAST(ts AS DATE) AS day, count(*) AS n FROM events GROUP BY ALL) SELECT event_type, day, CAST(sum(n) OVER (PARTITION BY event_type ORDER BY day RANGE BETWEEN INTERVAL 6 DAY PRECEDING AND CURRENT ROW) AS BIGINT) AS week FROM d")
def _(spark, sf_dir):
    days = _events(spark, sf_dir).groupBy("event_type", F.to_date("ts").alias("day")).agg(F.count("*").alias("n"))
    week = Window.partitionBy("event_type").orderBy(F.datediff("day", F.lit("2020-01-01"))).rangeBetween(-6, 0)
    return days.select("event_type", "day", F.sum("n").over(week).alias("week"))


@query(
    "recursive_range_counts",
    """WITH RECURSIVE v AS MATERIALIZED (SELECT l_extendedprice AS v FROM lineitem),
    p AS (SELECT 0.0::DOUBLE AS lo, 1048576.0::DOUBLE AS hi, (SELECT count(*) FROM v) AS n
      UNION ALL SELECT h.lo, h.hi, (SELECT count(*) FROM v WHERE v >= h.lo AND v < h.hi) AS n
        FROM (SELECT unnest([{'lo': lo, 'hi': (lo + hi) / 2}, {'lo': (lo + hi) / 2, 'hi': hi}]) AS h FROM p WHERE n > 5000))
    SELECT lo, hi, n FROM p WHERE n BETWEEN 1 AND 5000""",
)
def _(spark, sf_dir):
    """The second divide-and-conquer method: the parts of at most 5,000 rows."""
    parts, _ = recursive_range_counts(read(spark, sf_dir, "lineitem", ["l_extendedprice"]), "l_extendedprice", 5000, 0.0, 1048576.0)
    return parts


# uneven keys, Arrow functions, observed figures

@query("salted_join_segments", "SELECT c_mktsegment, count(*) AS lines, sum(CAST(o_totalprice * 100 AS BIGINT)) AS cents FROM orders JOIN customer ON o_custkey = c_custkey GROUP BY 1")
def _(spark, sf_dir):
    """Orders of customers with a bound of ten rows a task and key, so that most keys count as hot."""
    orders = read(spark, sf_dir, "orders", ["o_custkey", "o_totalprice"]).withColumnRenamed("o_custkey", "c_custkey")
    joined = skew.salted_join(orders, read(spark, sf_dir, "customer", ["c_custkey", "c_mktsegment"]), "c_custkey", 10)
    return joined.groupBy("c_mktsegment").agg(F.count("*").alias("lines"), F.sum(F.round(F.col("o_totalprice") * 100).cast("long")).alias("cents"))


@query("salted_count_events", "SELECT event_type, count(*) AS n FROM events GROUP BY 1")
def _(spark, sf_dir):
    return skew.salted_count(read(spark, sf_dir, "events", ["event_type"]), ["event_type"])


_TOP3 = f"WITH RECURSIVE {o.pattern_ctes('order_brand', COUNT(60))}, x AS (SELECT n_items, pattern, row_number() OVER (PARTITION BY n_items ORDER BY support DESC, pattern) AS k FROM p) SELECT n_items, string_agg(pattern, ',' ORDER BY k) AS best FROM x WHERE k <= 3 GROUP BY n_items"


@query("bounded_topk_order_brand", _TOP3)
def _(spark, sf_dir):
    """A grouped aggregate over Arrow: the three best patterns of each length."""
    found = _brands(spark, sf_dir)[0]
    return found.groupBy("n_items").agg(bounded_topk(3)("pattern", "support").alias("best")).select("n_items", F.array_join("best", ",").alias("best"))


@query("common_items_order_brand", f"WITH t AS ({ENCODING_SQL['order_brand']}), k AS (SELECT tid, list(item) AS items FROM t GROUP BY tid) SELECT a.tid, CAST(len(list_intersect(a.items, b.items)) AS BIGINT) AS common FROM k a JOIN k b ON b.tid = a.tid + 1")
def _(spark, sf_dir):
    """A scalar function over Arrow: brands that an order shares with the next one."""
    orders = ENCODINGS["order_brand"](spark, sf_dir).groupBy("tid").agg(F.collect_list("item").alias("items"))
    after = orders.select((F.col("tid") - 1).alias("tid"), F.col("items").alias("next"))
    return orders.join(after, "tid").select("tid", common_items("items", "next").alias("common"))


@query("observed_encoding_order_brand", f"WITH t AS ({ENCODING_SQL['order_brand']}) SELECT count(*) AS rows, count(DISTINCT item) AS items FROM t")
def _(spark, sf_dir):
    """Figures of a pass that is made anyway, taken from it by an observation."""
    from pyspark.sql import Observation

    seen = Observation()
    long = ENCODINGS["order_brand"](spark, sf_dir).observe(seen, F.count("*").alias("rows"), F.size(F.collect_set("item")).alias("items"))
    stored(long, shared_path(spark, "observed"))
    return spark.createDataFrame([(seen.get["rows"], seen.get["items"])], "rows long, items long")


@query("to_transactions_mail", f"WITH t AS ({ENCODING_SQL['doc_mail']}) SELECT item, count(*) AS support FROM t GROUP BY item")
def _(spark, sf_dir):
    return to_transactions(ENCODINGS["doc_mail"](spark, sf_dir), "tid", "item").groupBy("item").agg(F.count("*").alias("support"))


def flagship(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Best five patterns per brand by recursive sharded growth."""
    return mine(ENCODINGS["order_brand"](spark, sf_dir), COUNT(10), "recursive", k=5, q=5)
