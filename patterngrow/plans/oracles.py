"""SQL twins: exact patterns by a recursive query over vertical lists, and helpers."""

from __future__ import annotations

from patterngrow.config import MinSup
from patterngrow.sources.encodings import ENCODING_SQL


def least_sql(minsup: MinSup) -> str:
    if minsup.n is not None:
        return f"SELECT {minsup.n} AS least"
    return f"SELECT ({minsup.num} * count(DISTINCT tid) + {minsup.den - 1}) // {minsup.den} AS least FROM t"


def base_ctes(enc: str, minsup: MinSup) -> str:
    """t (tid, item), m (least), n (n), f (item, support, rank), e (tid, rank)."""
    return f"""t AS MATERIALIZED ({ENCODING_SQL[enc]}),
m AS MATERIALIZED ({least_sql(minsup)}),
n AS MATERIALIZED (SELECT count(DISTINCT tid) AS n FROM t),
f AS MATERIALIZED (SELECT item, support, CAST(row_number() OVER (ORDER BY support DESC, item) - 1 AS INTEGER) AS rank
  FROM (SELECT item, count(*) AS support FROM t GROUP BY item HAVING count(*) >= (SELECT least FROM m))),
e AS MATERIALIZED (SELECT tid, rank FROM t JOIN f USING (item))"""


def pattern_ctes(enc: str, minsup: MinSup) -> str:
    """base_ctes and p (pattern, n_items, support, items)."""
    return f"""{base_ctes(enc, minsup)},
v AS MATERIALIZED (SELECT item, list(tid) AS tids FROM t JOIN f USING (item) GROUP BY item),
r AS (SELECT [item] AS items, item AS last, tids FROM v
  UNION ALL SELECT list_append(r.items, v.item), v.item, list_intersect(r.tids, v.tids) FROM r JOIN v ON v.item > r.last
    WHERE len(list_intersect(r.tids, v.tids)) >= (SELECT least FROM m)),
p AS (SELECT array_to_string(items, '|') AS pattern, CAST(len(items) AS INTEGER) AS n_items, CAST(len(tids) AS BIGINT) AS support, items FROM r)"""


def patterns_sql(enc: str, minsup: MinSup) -> str:
    return f"WITH RECURSIVE {pattern_ctes(enc, minsup)} SELECT pattern, n_items, support FROM p"


def topk_sql(enc: str, minsup: MinSup, k: int, scope: str = "containing") -> str:
    item = "unnest(items) AS item"
    rows = f"SELECT {item}, pattern, n_items, support FROM p"
    if scope == "rarest":
        rows = f"SELECT arg_max(x.item, f.rank) AS item, pattern, n_items, x.support FROM (SELECT {item}, pattern, n_items, support FROM p) x JOIN f ON f.item = x.item GROUP BY pattern, n_items, x.support"
    return f"""WITH RECURSIVE {pattern_ctes(enc, minsup)}, x AS ({rows}),
y AS (SELECT *, CAST(row_number() OVER (PARTITION BY item ORDER BY support DESC, n_items, pattern) AS INTEGER) AS rnk FROM x)
SELECT item, rnk, pattern, n_items, support FROM y WHERE rnk <= {k}"""


def gid_sql(q: int, policy: str) -> str:
    return f"rank % {q}" if policy == "round_robin" else f"rank * {q} // greatest((SELECT count(*) FROM f), 1)"


def shard_ctes(enc: str, minsup: MinSup, q: int | None, policy: str = "round_robin") -> str:
    """base_ctes and s (gid, path, w); ``q`` None makes one shard per item."""
    gid = gid_sql(q, policy) if q else "rank"
    return f"""{base_ctes(enc, minsup)},
paths AS MATERIALIZED (SELECT tid, list_sort(list(rank)) AS path FROM e GROUP BY tid),
ends AS (SELECT tid, {gid} AS gid, max(rank) AS last FROM e GROUP BY ALL),
s AS MATERIALIZED (SELECT CAST(gid AS INTEGER) AS gid, list_filter(path, lambda x: x <= last) AS path, count(*) AS w FROM ends JOIN paths USING (tid) GROUP BY ALL)"""


def stats_ctes(enc: str, minsup: MinSup, q: int | None, policy: str = "round_robin") -> str:
    """shard_ctes and st: the statistics of every top tree."""
    return f"""{shard_ctes(enc, minsup, q, policy)},
cell AS MATERIALIZED (SELECT gid, path, w, unnest(path) AS rank FROM s),
head AS MATERIALIZED (SELECT gid, rank, sum(w) AS support FROM cell GROUP BY gid, rank),
hs AS (SELECT gid, count(*) AS header_size, count(*) FILTER (support >= (SELECT least FROM m)) AS header_kept FROM head GROUP BY gid),
kept AS (SELECT gid, path, count(*) AS k FROM cell JOIN head USING (gid, rank) WHERE support >= (SELECT least FROM m) GROUP BY gid, path),
dk AS (SELECT gid, max(k) AS depth_kept FROM kept GROUP BY gid),
dp AS (SELECT gid, max(len(path)) AS depth, sum(len(path)) AS cells, sum(w) AS weight FROM s GROUP BY gid),
pre AS (SELECT gid, path[1:i] AS prefix, sum(w) AS count FROM (SELECT gid, path, w, unnest(range(1, len(path) + 1)) AS i FROM s) GROUP BY gid, prefix),
np AS (SELECT gid, count(*) AS nodes, coalesce(max(len(prefix)) FILTER (count >= (SELECT least FROM m)), 0) AS path_depth FROM pre GROUP BY gid),
st AS MATERIALIZED (SELECT gid, CAST(depth AS INTEGER) AS depth, CAST(coalesce(depth_kept, 0) AS INTEGER) AS depth_kept, CAST(cells AS BIGINT) AS cells, CAST(weight AS BIGINT) AS weight,
  CAST(header_size AS INTEGER) AS header_size, CAST(header_kept AS INTEGER) AS header_kept, nodes, CAST(path_depth AS INTEGER) AS path_depth
  FROM dp JOIN hs USING (gid) JOIN np USING (gid) LEFT JOIN dk USING (gid))"""


def gain_sql(costs: str, score: str, name: str) -> str:
    """Ten points of the gain curve of ``score`` over a relation with gid and cost."""
    return f"""SELECT '{name}' AS predictor, decile, k AS n_trees, round(upto / total, 6) AS share FROM (
  SELECT CAST(row_number() OVER o AS INTEGER) AS k, sum(cost) OVER (ORDER BY {score} DESC, gid ROWS UNBOUNDED PRECEDING) AS upto, sum(cost) OVER () AS total, count(*) OVER () AS n FROM {costs}
  WINDOW o AS (ORDER BY {score} DESC, gid)) JOIN (SELECT CAST(unnest(range(1, 11)) AS INTEGER) AS decile) d ON k = CAST(ceil(n * decile / 10.0) AS INTEGER)"""


def generation_ctes(enc: str, minsup: MinSup, q: int, delta: int, policy: str = "round_robin") -> str:
    """stats_ctes and glog (gen, tasks, heavy, light, child_rows): what a run with the threshold delta does.

    A task is a pattern, items from the rarest on, whose prefixes are all heavy. Its tree has the items that extend it to
    longer patterns below its last item; the depth is the largest number of them in one transaction.
    """
    return f"""{stats_ctes(enc, minsup, q, policy)},
byrank AS MATERIALIZED (SELECT rank, list(tid) AS tids FROM e GROUP BY rank),
ext AS (SELECT [rank] AS items, rank AS last, tids FROM byrank
  UNION ALL SELECT list_append(ext.items, b.rank), b.rank, list_intersect(ext.tids, b.tids) FROM ext JOIN byrank b ON b.rank < ext.last
    WHERE len(list_intersect(ext.tids, b.tids)) >= (SELECT least FROM m)),
part AS MATERIALIZED (SELECT items[:-2] AS parent, tids FROM ext WHERE len(items) > 1),
tree AS MATERIALIZED (SELECT parent, header, depth FROM (SELECT parent, count(*) AS header FROM part GROUP BY parent)
  JOIN (SELECT parent, max(c) AS depth FROM (SELECT parent, tid, count(*) AS c FROM (SELECT parent, unnest(tids) AS tid FROM part) GROUP BY ALL) GROUP BY parent) USING (parent)),
walk AS (SELECT 1 AS gen, ext.items, tree.header, tree.header IS NOT NULL AND (tree.depth >= {delta} OR tree.header >= {delta}) AS heavy, st.gid
    FROM ext JOIN st ON st.gid = {gid_sql(q, policy).replace("rank", "ext.items[1]")} LEFT JOIN tree ON tree.parent = ext.items WHERE len(ext.items) = 1 AND st.depth_kept >= {delta}
  UNION ALL SELECT walk.gen + 1, ext.items, tree.header, tree.header IS NOT NULL AND (tree.depth >= {delta} OR tree.header >= {delta}), walk.gid
    FROM walk JOIN ext ON ext.items[:-2] = walk.items AND len(ext.items) = len(walk.items) + 1 LEFT JOIN tree ON tree.parent = ext.items WHERE walk.heavy),
tasklog AS MATERIALIZED (SELECT gen, items, heavy, header, gid FROM walk WHERE header IS NOT NULL
  UNION ALL SELECT 0, [], depth_kept >= {delta}, (SELECT count(*) FROM f WHERE {gid_sql(q, policy)} = st.gid), gid FROM st),
glog AS MATERIALIZED (SELECT CAST(gen AS INTEGER) AS gen, count(*) AS tasks, count(*) FILTER (heavy) AS heavy, count(*) FILTER (NOT heavy) AS light, CAST(coalesce(sum(header) FILTER (heavy), 0) AS BIGINT) AS child_rows, count(DISTINCT gid) FILTER (heavy) AS shards
  FROM tasklog GROUP BY gen)"""


def generations_sql(enc: str, thresholds, q: int, delta: int) -> str:
    one = "(WITH RECURSIVE {} SELECT CAST((SELECT least FROM m) AS INTEGER) AS min_count, gen, tasks, heavy, light, child_rows, heavy AS child_jobs FROM glog)"
    return " UNION ALL ".join(one.format(generation_ctes(enc, m, q, delta)) for m in thresholds)
