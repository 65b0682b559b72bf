"""DuckDB SQL with the same results as the registered queries.

None of it uses the floor key's pruning rule, so it checks the engine
independently.  Fronts are NOT EXISTS over the rows themselves, over distinct
vectors, or over groups that keep the least value of one dimension.
"""

from __future__ import annotations

from collections.abc import Sequence
from itertools import combinations

LINE = {"qty": "l_quantity", "price": "l_extendedprice", "disc": "l_discount", "tax": "l_tax"}
ROW = "l_orderkey, l_suppkey, l_quantity, l_extendedprice, l_discount, l_tax"
U = ("price", "disc", "tax")
SITED = f"SELECT s_nationkey::INTEGER AS site_id, l_suppkey AS shard_id, {ROW} FROM lineitem JOIN supplier ON l_suppkey = s_suppkey"


def beats(b: str, a: str, columns: Sequence[str], strict: bool = False) -> str:
    if strict:
        return " AND ".join(f"{b}.{c} < {a}.{c}" for c in columns)
    return " AND ".join(f"{b}.{c} <= {a}.{c}" for c in columns) + " AND (" + " OR ".join(f"{b}.{c} < {a}.{c}" for c in columns) + ")"


def plain(source: str, columns: Sequence[str], out: str, by: Sequence[str] = (), strict: bool = False) -> str:
    """The definition; with ``by`` within equal keys."""
    same = "".join(f" AND b.{k} = a.{k}" for k in by)
    return f"WITH t AS ({source}) SELECT {out} FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', columns, strict)}{same})"


def collapsed(source: str, dims: Sequence[str], out: str = ROW) -> str:
    """Groups of the few-valued dimensions with the least price; then back to the rows."""
    columns = [LINE[d] for d in dims]
    low = [c for c in columns if c != LINE["price"]]
    keys = ", ".join(low)
    priced = LINE["price"] in columns
    if not low:
        return f"WITH t AS ({source}) SELECT {out} FROM t WHERE l_extendedprice = (SELECT min(l_extendedprice) FROM t)"
    groups = f"SELECT {keys}" + (", min(l_extendedprice) AS l_extendedprice" if priced else "") + f" FROM t GROUP BY {keys}"
    return f"WITH t AS ({source}), v AS ({groups}), f AS (SELECT * FROM v a WHERE NOT EXISTS (SELECT 1 FROM v b WHERE {beats('b', 'a', columns)})) SELECT {out} FROM t JOIN f USING ({', '.join(columns)})"


def core_of_line(source: str, out: str = ROW) -> str:
    """A row stays if no group that is smaller on three dimensions has a smaller least price."""
    low = ["l_quantity", "l_discount", "l_tax"]
    keys = ", ".join(low)
    return f"""WITH t AS ({source}), g AS (SELECT {keys}, min(l_extendedprice) AS p FROM t GROUP BY {keys}),
m AS (SELECT {", ".join(f"a.{c}" for c in low)}, min(b.p) AS rival FROM g a LEFT JOIN g b ON {beats("b", "a", low, True)} GROUP BY {", ".join(f"a.{c}" for c in low)})
SELECT {out} FROM t JOIN m USING ({keys}) WHERE rival IS NULL OR l_extendedprice <= rival"""


#: Scaled by bounds, as the engine does: (x - low) / (high - low).
SCALED = f"""t AS ({SITED}), e AS (SELECT {", ".join(f"min({c}) AS lo_{d}, CASE WHEN max({c}) > min({c}) THEN max({c}) - min({c}) ELSE 1 END AS w_{d}" for d, c in LINE.items())} FROM t),
k AS (SELECT t.*, {", ".join(f"({c} - lo_{d}) / w_{d} AS s_{d}" for d, c in LINE.items())} FROM t, e),
x AS (SELECT *, least(s_qty, s_price, s_disc, s_tax) AS floor_key, least({", ".join(f"s_{d}" for d in U)}) AS low_u, greatest({", ".join(f"s_{d}" for d in U)}) AS reach FROM k)"""

TREE = """h AS (SELECT n_nationkey::INTEGER AS site_id, min(n_nationkey) OVER (PARTITION BY n_regionkey)::INTEGER AS head, min(n_nationkey) OVER ()::INTEGER AS root FROM nation),
tree AS (SELECT site_id, head, root, CASE WHEN site_id = root THEN 0 WHEN site_id = head OR head = root THEN 1 ELSE 2 END AS depth FROM h)"""


def survivors(cutoff: str, condition: str) -> str:
    return f"WITH {SCALED}, c AS (SELECT {cutoff} AS cut) SELECT count(*) AS n_rows, count(*) FILTER ({condition}) AS n_left FROM x, c"


SITE_FRONT = f"f AS (SELECT * FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', [LINE[d] for d in U])} AND b.site_id = a.site_id))"
PART = ("p_size", "p_retailprice")
PART_OUT = "p_partkey, p_size, p_retailprice"
PARTS = f"SELECT {PART_OUT}, p_brand FROM part"
ANTI = f"SELECT site_id, {ROW} FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', list(LINE.values()), True)} AND b.site_id = a.site_id)"
FLAG = collapsed("SELECT * FROM lineitem", U)
_MAX = "SELECT c_custkey, c_mktsegment, c_acctbal, c_nationkey, -c_acctbal AS neg FROM customer"

_WIDE = """w AS (SELECT l_suppkey AS shard, s_nationkey AS site, l_quantity AS x0, l_extendedprice AS x1, l_discount AS x2, l_tax AS x3, l_shipdate::DATE AS x4, o_totalprice AS x5, o_orderdate::DATE AS x6, p_size AS x7, p_retailprice AS x8, s_acctbal AS x9
FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey)"""


def _core_size(d: int, by: str) -> str:
    return f"(SELECT count(*) FROM w a WHERE NOT EXISTS (SELECT 1 FROM w b WHERE b.{by} = a.{by} AND {beats('b', 'a', [f'x{i}' for i in range(d)], True)}))"


_DEALT = "v AS (SELECT vec_id % 200 AS shard, (vec_id % 200) // 20 AS site, " + ", ".join(f"embedding[{i + 1}]::DOUBLE AS x{i}" for i in range(10)) + " FROM embeddings)"


def _dealt_sizes(d: int) -> str:
    sent, kept = (_core_size(d, by).replace("FROM w ", "FROM v ") for by in ("shard", "site"))
    return f"SELECT {d} AS d, (SELECT count(*) FROM v) AS n_rows, {sent} AS n_sent, {kept} AS n_kept"


#: Cutoffs of the four policies at each site with rows, and the sites' cores with key and reach.
POLICIES = f"""{SCALED}, {TREE}, m AS (SELECT site_id, min(reach) AS r FROM x GROUP BY 1),
q AS (SELECT m.site_id, 'none' AS policy, 'inf'::DOUBLE AS cut FROM m UNION ALL SELECT m.site_id, 'global', (SELECT min(r) FROM m) FROM m
UNION ALL SELECT m.site_id, 'origin', coalesce((SELECT min(r) FROM m JOIN tree USING (site_id) WHERE site_id = root), 'inf'::DOUBLE) FROM m
UNION ALL SELECT m.site_id, 'relayed', least(m.r, coalesce(b.r, 'inf'::DOUBLE), coalesce(o.r, 'inf'::DOUBLE)) FROM m JOIN tree ON tree.site_id = m.site_id LEFT JOIN m b ON b.site_id = head LEFT JOIN m o ON o.site_id = root),
c AS (SELECT * FROM x a WHERE NOT EXISTS (SELECT 1 FROM x b WHERE {beats("b", "a", list(LINE.values()), True)} AND b.site_id = a.site_id)),
l AS (SELECT c.*, policy, cut FROM c JOIN q ON q.site_id = c.site_id AND floor_key <= cut AND low_u <= cut)"""
#: Each policy's answers at the sites: of what the cutoff leaves, the front.
SENT = f"""s AS (SELECT l.* FROM l JOIN (SELECT * FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats("b", "a", [LINE[d] for d in U])} AND b.site_id = a.site_id)) f
ON f.site_id = l.site_id AND f.l_orderkey = l.l_orderkey AND f.l_suppkey = l.l_suppkey AND {" AND ".join(f"f.{c} = l.{c}" for c in LINE.values())})"""

_subsets = [c for n in range(1, 5) for c in combinations(LINE, n)]

ORACLES: dict[str, str] = {
    "front_1d_discount": f"SELECT {ROW} FROM lineitem WHERE l_discount = (SELECT min(l_discount) FROM lineitem)",
    "front_2d_qty_price": f"WITH g AS (SELECT l_quantity, min(l_extendedprice) AS p FROM lineitem GROUP BY 1), r AS (SELECT *, min(p) OVER (ORDER BY l_quantity ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM g) SELECT {ROW} FROM lineitem l JOIN r USING (l_quantity) WHERE l_extendedprice = p AND (before IS NULL OR p < before)",
    "front_3d": FLAG,
    "front_4d": collapsed("SELECT * FROM lineitem", tuple(LINE)),
    "planned_front": FLAG,
    "pilot_front": FLAG,
    "collapse_least_front": collapsed("SELECT * FROM lineitem", tuple(LINE)),
    "laws_part": "SELECT law, 0::BIGINT AS n_broken FROM (VALUES ('subspace_witness'), ('front_in_core'), ('every_front_in_core'), ('cutoff_safe'), ('local_necessity'), ('merge_monoid'), ('modes_agree')) AS v(law)",
    "no_containment_part": f"WITH t AS (SELECT p_partkey, p_size, p_retailprice FROM part), s AS (SELECT * FROM t WHERE p_size = (SELECT min(p_size) FROM t)), l AS (SELECT * FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', ('p_size', 'p_retailprice'))})) SELECT 'small' AS side, count(*) AS n_rows FROM (SELECT * FROM s EXCEPT ALL SELECT * FROM l) UNION ALL SELECT 'large', count(*) FROM (SELECT * FROM l EXCEPT ALL SELECT * FROM s)",
    "front_part": plain(PARTS, PART, PART_OUT),
    "anti_join_part": plain(PARTS, PART, PART_OUT),
    "ship_all_part": plain(PARTS, PART, PART_OUT),
    "front_orders_price_day": "WITH g AS (SELECT o_orderdate, min(o_totalprice) AS p FROM orders GROUP BY 1), r AS (SELECT *, min(p) OVER (ORDER BY o_orderdate ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM g) SELECT o_orderkey, o_totalprice FROM orders JOIN r USING (o_orderdate) WHERE o_totalprice = p AND (before IS NULL OR p < before)",
    "front_max_dir": plain(_MAX, ("neg", "c_nationkey"), "c_custkey, c_acctbal, c_nationkey"),
    "front_per_group_segment": plain(_MAX, ("neg", "c_nationkey"), "c_custkey, c_mktsegment, c_acctbal, c_nationkey", by=["c_mktsegment"]),
    "front_mixed_docs": "WITH j AS (SELECT doc_id, n_chars, quality, toxic FROM documents JOIN labels USING (doc_id)), g AS (SELECT quality, toxic, min(n_chars) AS c FROM j GROUP BY 1, 2), f AS (SELECT * FROM g a WHERE NOT EXISTS (SELECT 1 FROM g b WHERE b.c <= a.c AND b.quality >= a.quality AND b.toxic <= a.toxic AND (b.c < a.c OR b.quality > a.quality OR b.toxic < a.toxic))) SELECT doc_id, n_chars, j.quality, j.toxic FROM j JOIN f ON j.quality = f.quality AND j.toxic = f.toxic AND n_chars = c",
    "front_embeddings_6": plain("SELECT vec_id, " + ", ".join(f"embedding[{i + 1}]::DOUBLE AS e{i}" for i in range(6)) + " FROM embeddings", [f"e{i}" for i in range(6)], "vec_id"),
    "array_dominance_embeddings": "WITH v AS (SELECT vec_id, embedding[1] AS a, embedding[2] AS b, embedding[3] AS c FROM embeddings) SELECT x.vec_id, count(y.vec_id) AS n_dominated FROM v x LEFT JOIN v y ON x.a <= y.a AND x.b <= y.b AND x.c <= y.c AND (x.a < y.a OR x.b < y.b OR x.c < y.c) GROUP BY 1",
    "core_part": plain(PARTS, PART, PART_OUT, strict=True),
    "core_lineitem_4d": core_of_line("SELECT * FROM lineitem"),
    "shard_core_by_supplier": plain("SELECT * FROM lineitem", list(LINE.values()), ROW, by=["l_suppkey"], strict=True),
    "site_core_by_nation": f"WITH t AS ({SITED}) {ANTI}",
    "admit_shard_core": f"WITH t AS ({SITED}) {ANTI}",
    "streaming_admit": f"WITH t AS ({SITED}) {ANTI}",
    "evict_shard_core": f"WITH s AS ({SITED}), t AS (SELECT * FROM s WHERE shard_id <> (SELECT min(shard_id) FROM s)) {ANTI}",
    "selectivity_counts": f"WITH t AS ({SITED}), s AS ({plain('SELECT * FROM t', list(LINE.values()), '*', by=['shard_id'], strict=True).replace('WITH t AS (SELECT * FROM t) ', '')}), n AS ({ANTI}) SELECT (SELECT count(*) FROM t) AS n_rows, (SELECT count(*) FROM s) AS n_shard_core, (SELECT count(*) FROM n) AS n_site_core",
    "rollup_selectivity": f"WITH t AS ({SITED}), s AS ({plain('SELECT * FROM t', list(LINE.values()), '*', by=['shard_id'], strict=True).replace('WITH t AS (SELECT * FROM t) ', '')}) SELECT site_id, shard_id, count(*) AS n_core FROM s GROUP BY ROLLUP (site_id, shard_id)",
    "value_match_superset_part": f"WITH t AS ({PARTS}), f AS (SELECT * FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', PART)})) SELECT {PART_OUT} FROM t WHERE p_size IN (SELECT p_size FROM f) OR p_retailprice IN (SELECT p_retailprice FROM f)",
    "union_of_fronts_part": f"WITH t AS ({PARTS}) SELECT {PART_OUT} FROM t a WHERE p_size = (SELECT min(p_size) FROM t) OR p_retailprice = (SELECT min(p_retailprice) FROM t) OR NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', PART)})",
    "full_space_missing_part": f"WITH t AS ({PARTS}), f AS (SELECT * FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', PART)})) SELECT {PART_OUT} FROM t WHERE p_size = (SELECT min(p_size) FROM t) AND NOT (p_partkey IN (SELECT p_partkey FROM f) AND p_size = (SELECT min(p_size) FROM f))",
    "all_subspaces_sizes": " UNION ALL ".join(f"SELECT '{','.join(d)}' AS dims, count(*) AS n_rows FROM ({collapsed('SELECT * FROM lineitem', d)})" for d in _subsets),
    "w_selectivity": f"WITH {_WIDE} " + " UNION ALL ".join(f"SELECT {d} AS d, (SELECT count(*) FROM w) AS n_rows, {_core_size(d, 'shard')} AS n_shard_core, {_core_size(d, 'site')} AS n_site_core" for d in (5, 6, 7, 8, 9, 10)),
    "w_selectivity_uniform": f"WITH {_DEALT}, n AS (" + " UNION ALL ".join(map(_dealt_sizes, (5, 6, 7, 8, 9, 10))) + ") SELECT *, n_sent / n_rows AS sel_shard, n_kept / n_rows AS sel_site, n_kept / n_sent AS ratio FROM n",
    "origin_cutoff_survivors": survivors("(SELECT min(reach) FROM x WHERE site_id = (SELECT min(site_id) FROM x))", "WHERE floor_key <= cut"),
    "global_cutoff_survivors": survivors("(SELECT min(reach) FROM x)", "WHERE floor_key <= cut"),
    "query_key_survivors": survivors("(SELECT min(reach) FROM x)", "WHERE floor_key <= cut AND low_u <= cut"),
    "relayed_cutoff_per_site": f"WITH {SCALED}, {TREE}, m AS (SELECT site_id, min(reach) AS r FROM x GROUP BY 1), c AS (SELECT tree.site_id, least(coalesce(a.r, 'inf'::DOUBLE), coalesce(b.r, 'inf'::DOUBLE), coalesce(o.r, 'inf'::DOUBLE)) AS cut FROM tree LEFT JOIN m a ON a.site_id = tree.site_id LEFT JOIN m b ON b.site_id = head LEFT JOIN m o ON o.site_id = root) SELECT x.site_id, count(*) FILTER (WHERE floor_key <= cut) AS n_left FROM x JOIN c ON c.site_id = x.site_id GROUP BY 1",
    "pilot_core_part": plain(PARTS, PART, PART_OUT, strict=True),
    "store_build": f"WITH t AS ({SITED}) {ANTI}",
    "streaming_restart": f"WITH t AS ({SITED}) {ANTI}",
    "mode_survivors": f"WITH {POLICIES} SELECT policy, site_id, count(*) AS n_left FROM l GROUP BY 1, 2",
    "mode_rows_scanned": f"WITH {POLICIES}, g AS (SELECT policy, site_id, floor_key, min(cut) AS cut, count(*) AS n, min(reach) AS r FROM l GROUP BY 1, 2, 3), w AS (SELECT *, min(r) OVER (PARTITION BY policy, site_id ORDER BY floor_key ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING) AS before FROM g) SELECT policy, site_id, coalesce(sum(n) FILTER (WHERE floor_key <= cut AND (before IS NULL OR floor_key <= before)), 0)::BIGINT AS n_scanned FROM w GROUP BY 1, 2",
    "mode_rows_sent": f"WITH {POLICIES}, {SENT} SELECT policy, site_id, count(*) AS n_sent FROM s GROUP BY 1, 2",
    "mode_link_rows": f"""WITH {POLICIES}, {SENT}, p AS (SELECT s.*, head, root, depth FROM s JOIN tree ON tree.site_id = s.site_id),
g AS (SELECT policy, site_id AS link, l_extendedprice, l_discount, l_tax FROM p WHERE site_id <> head AND site_id <> root UNION ALL SELECT policy, head, l_extendedprice, l_discount, l_tax FROM p WHERE head <> root),
u AS (SELECT policy, count(*) AS n FROM g a WHERE NOT EXISTS (SELECT 1 FROM g b WHERE b.policy = a.policy AND b.link = a.link AND {beats("b", "a", [LINE[d] for d in U])}) GROUP BY 1)
SELECT policy, 'central' AS merge, sum(depth)::BIGINT AS n_hop_rows FROM p GROUP BY 1 UNION ALL SELECT k.policy, 'relayed', coalesce(u.n, 0)::BIGINT FROM (VALUES ('none'), ('origin'), ('relayed'), ('global')) AS k(policy) LEFT JOIN u USING (policy)""",
    "site_front_sizes": f"WITH t AS ({SITED}), {SITE_FRONT} SELECT site_id, count(*) AS n_front FROM f GROUP BY 1",
    "volume_rows_central": f"WITH t AS ({SITED}), {SITE_FRONT}, {TREE} SELECT coalesce(sum(depth), 0)::BIGINT AS n_hop_rows FROM f JOIN tree ON tree.site_id = f.site_id",
    "volume_rows_relayed": f"WITH t AS ({SITED}), {TREE}, s AS (SELECT tree.site_id, head, root, l_extendedprice, l_discount, l_tax FROM t JOIN tree ON tree.site_id = t.site_id), g AS (SELECT site_id AS link, l_extendedprice, l_discount, l_tax FROM s WHERE site_id <> head AND site_id <> root UNION ALL SELECT head, l_extendedprice, l_discount, l_tax FROM s WHERE head <> root) SELECT link AS site_id, count(*) AS n_rows FROM g a WHERE NOT EXISTS (SELECT 1 FROM g b WHERE b.link = a.link AND {beats('b', 'a', [LINE[d] for d in U])}) GROUP BY 1",
    "front_constrained_1998": collapsed("SELECT * FROM lineitem WHERE l_shipdate >= TIMESTAMP '1998-01-01'", U),
    "front_daily_events": plain("SELECT *, date_trunc('day', ts) AS day FROM events", ("value", "user_id"), "event_id, strftime(day, '%Y-%m-%d %H:%M:%S') AS pane", by=["day"]),
    "front_sliding_events": plain("SELECT events.*, date_trunc('day', ts) - to_days(i::INTEGER) AS pane FROM events, range(0, 2) AS r(i)", ("value", "user_id"), "event_id, strftime(pane, '%Y-%m-%d %H:%M:%S') AS pane", by=["pane"]),
    "front_session_events": plain("SELECT *, sum(fresh) OVER (PARTITION BY user_id ORDER BY ts, event_id) AS session FROM (SELECT *, (coalesce(ts - lag(ts) OVER (PARTITION BY user_id ORDER BY ts, event_id) >= INTERVAL 12 HOURS, true))::INTEGER AS fresh FROM events)", ("value", "event_id"), "event_id, user_id", by=["user_id", "session"]),
    "json_dim_events": plain("SELECT event_id, (props::JSON ->> '$.k')::DOUBLE AS k, value FROM events WHERE (props::JSON ->> '$.k') IS NOT NULL", ("k", "value"), "event_id"),
    "layers_part": f"WITH t AS ({PARTS}), f AS (SELECT * FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE {beats('b', 'a', PART)})), r AS (SELECT * FROM t WHERE p_partkey NOT IN (SELECT p_partkey FROM f)) SELECT p_partkey, 1 AS layer FROM f UNION ALL SELECT p_partkey, 2 FROM r a WHERE NOT EXISTS (SELECT 1 FROM r b WHERE {beats('b', 'a', PART)})",
    "topk_reach": f"WITH {SCALED} SELECT {ROW} FROM x ORDER BY reach, {ROW} LIMIT 10",
    "dominance_count_supplier": "WITH v AS (SELECT s_acctbal, s_nationkey::BIGINT AS s_nationkey, count(*) AS n_rows FROM supplier GROUP BY 1, 2) SELECT a.s_acctbal, a.s_nationkey, a.n_rows, coalesce(sum(b.n_rows), 0)::BIGINT AS n_dominated FROM v a LEFT JOIN v b ON a.s_acctbal <= b.s_acctbal AND a.s_nationkey <= b.s_nationkey AND (a.s_acctbal < b.s_acctbal OR a.s_nationkey < b.s_nationkey) GROUP BY 1, 2, 3",
    "wide_offer_front_k3": f"WITH t AS (SELECT l_orderkey, l_partkey, l_suppkey, l_quantity, p_size, l_discount FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN part ON l_partkey = p_partkey JOIN supplier ON l_suppkey = s_suppkey), v AS (SELECT DISTINCT l_quantity, p_size, l_discount FROM t), f AS (SELECT * FROM v a WHERE NOT EXISTS (SELECT 1 FROM v b WHERE {beats('b', 'a', ('l_quantity', 'p_size', 'l_discount'))})) SELECT l_orderkey, l_partkey, l_suppkey, l_quantity, p_size, l_discount FROM t JOIN f USING (l_quantity, p_size, l_discount)",
    "collapsed_vectors": "SELECT l_quantity, l_discount, l_tax, count(*) AS n_rows FROM lineitem GROUP BY 1, 2, 3",
    "as_of_event_price": "WITH k AS (SELECT min(event_type) AS k FROM events), r AS (SELECT user_id, ts, max(value) AS v FROM events, k WHERE event_type <> k GROUP BY 1, 2), e AS (SELECT events.* FROM events, k WHERE event_type = k) SELECT event_id, v AS last_value FROM e ASOF LEFT JOIN r ON e.user_id = r.user_id AND e.ts >= r.ts",
    "udtf_front": plain(PARTS, PART, "p_partkey, p_brand", by=["p_brand"]),
    "udaf_front": f"WITH t AS ({PARTS}) SELECT p_brand, count(DISTINCT (p_size, p_retailprice)) AS n_vectors FROM t a WHERE NOT EXISTS (SELECT 1 FROM t b WHERE b.p_brand = a.p_brand AND {beats('b', 'a', PART)}) GROUP BY 1",
} | dict.fromkeys(("mode_ftfm", "mode_ftpm", "mode_rtfm", "mode_rtpm", "mode_global_tree", "naive", "resort_merge", "kway_merge", "cross_filter_merge"), FLAG)
