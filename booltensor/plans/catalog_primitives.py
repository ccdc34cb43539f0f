"""Registered queries on tensor primitives, algebra and measures, with their DuckDB twins."""

from __future__ import annotations

from pyspark.sql import functions as F

from ..functions.bits import register
from ..operators import algebra as al
from ..operators import measures as me
from ..operators import tensor as te
from ..sources.tables import TENSORS, load, ones, tensor

RANK = 3
SET = 1 << RANK

#: DuckDB texts of three tensors, built without the engine.
EV = "ev AS (SELECT DISTINCT dense_rank() OVER (ORDER BY user_id) - 1 AS i, dense_rank() OVER (ORDER BY event_type) - 1 AS j, dense_rank() OVER (ORDER BY day(ts)) - 1 AS k FROM events)"
ORD = "od AS (SELECT DISTINCT dense_rank() OVER (ORDER BY o_custkey) - 1 AS i, dense_rank() OVER (ORDER BY o_orderpriority) - 1 AS j, dense_rank() OVER (ORDER BY year(o_orderdate) * 12 + month(o_orderdate)) - 1 AS k FROM orders)"
NAT = """nt AS (SELECT dense_rank() OVER (ORDER BY c_nationkey) - 1 AS i, dense_rank() OVER (ORDER BY s_nationkey) - 1 AS j,
  dense_rank() OVER (ORDER BY year(o_orderdate) * 12 + month(o_orderdate)) - 1 AS k, o_orderpriority AS prio
  FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN supplier ON l_suppkey = s_suppkey)"""
FACTORS = f"fa AS (SELECT DISTINCT i AS idx, (7 * i) % {SET} AS mask FROM ev), fb AS (SELECT DISTINCT j AS idx, (3 * j + 1) % {SET} AS mask FROM ev), fc AS (SELECT DISTINCT k AS idx, (5 * k + 2) % {SET} AS mask FROM ev)"
REC = "rec AS (SELECT fa.idx AS i, fb.idx AS j, fc.idx AS k, fa.mask & fb.mask & fc.mask AS m FROM fa CROSS JOIN fb CROSS JOIN fc)"


def events(spark, d):
    """(tensor, dictionaries, start factors) of user x type x day."""
    t, dicts = tensor(spark, d, "t_user_type_day")
    return t, dicts, al.arith_start(spark, t.dims, RANK)


def _orders(spark, d):
    return tensor(spark, d, "t_cust_prio_month")[0]


def _two(spark, d):
    """Nation x nation x month for two order priorities, numbered alike."""
    facts, cols = TENSORS["t_cnat_snat_month"]
    rows = facts(spark, d)
    _, dicts = te.from_facts(rows, cols)
    return tuple(te.from_facts(rows.filter(F.col("o_orderpriority") == p), cols, dicts)[0] for p in ("1-URGENT", "2-HIGH"))


def p_encode(spark, d):
    _, dicts = tensor(spark, d, "t_cust_prio_month")
    out = None
    for n, x in enumerate(dicts, 1):
        part = x.select(F.lit(n).alias("mode"), "idx", F.col("label").cast("string").alias("label"))
        out = part if out is None else out.unionByName(part)
    return out


def p_outer(spark, d):
    n, r = load(spark, d, "nation"), load(spark, d, "region")
    key = lambda t, c: t.select(F.col(c).cast("long").alias("idx"))
    return te.outer(key(n.filter("n_regionkey = 1"), "n_nationkey"), key(r, "r_regionkey"), key(n.filter("n_regionkey = 2"), "n_nationkey"))


def _small(spark, d):
    n, r = load(spark, d, "nation").count(), load(spark, d, "region").count()
    return al.arith_factor(spark, n, RANK, 7, 0), al.arith_factor(spark, r, RANK, 3, 1), n, r


def p_kron(spark, d):
    a, b, n, r = _small(spark, d)
    coo = lambda m: al.to_coo(m, RANK).select(F.col("idx").alias("row"), F.col("r").cast("long").alias("col"))
    return al.kron(coo(a), coo(b), r, RANK)


def p_khatri_rao(spark, d):
    a, b, n, r = _small(spark, d)
    return al.khatri_rao(a, b, r)


def p_kr_range(spark, d):
    a, b, n, r = _small(spark, d)
    return al.khatri_rao(a, b, r, (7, 41))


def p_bool_matmul(spark, d):
    t, _, (a, b, c) = events(spark, d)
    return al.bool_matmul(a, al.khatri_rao(c, b, t.dims[1]))


def p_masks(spark, d):
    """Masks from coordinates of the membership of customers in order priorities."""
    o = _orders(spark, d).df
    return al.to_masks(o.select(F.col("i").alias("idx"), F.col("j").cast("int").alias("r")))


def p_sql_functions(spark, d):
    """The registered mask functions in SQL text."""
    register(spark)
    load(spark, d, "nation").select(F.col("n_nationkey").cast("long").alias("n")).createOrReplaceTempView("bt_nations")
    return spark.sql("SELECT n, bt_setbit(n, 2) AS on2, bt_clearbit(n, 0) AS off0, bt_hit(n, 6L, 3L) AS hit, bt_key(n, 15L, 1, 2) AS key, bt_hash32(CAST(n AS STRING)) AS h FROM bt_nations")


def _unfolded(mode):
    return lambda s, d: te.unfold(_orders(s, d), mode)


def p_fold(spark, d):
    t = _orders(spark, d)
    return te.fold(te.unfold(t, 2), 2, t.dims).df


def p_unfold_range(spark, d):
    t = _orders(spark, d)
    return te.unfolded_range(t, 1, 7, 93)


def p_error_split(spark, d):
    t, _, f = events(spark, d)
    return me.error_split(t, *f)


def p_quality(spark, d):
    t, _, f = events(spark, d)
    return me.quality(t, *f)


def p_factor_density(spark, d):
    return me.factor_density(events(spark, d)[2][0], RANK)


def p_reconstruct(spark, d):
    t, _, f = events(spark, d)
    return al.reconstruct(*f, RANK, t.dims).df


def p_tensor_sizes(spark, d):
    """Ones of every tensor of the catalogue that SQL counts cheaply."""
    out = None
    for name in ("t_cust_supp_year", "t_user_type_hour", "t_part_supp_month", "t_user_prop_type", "t_cnat_brand_month", "t_segm_brand_qty", "t_conv_turn_role", "t_vec_dim_label", "t_source_lang_word", "t_user_user_hour"):
        part = ones(spark, d, name).select(F.lit(name).alias("name"), "nnz")
        out = part if out is None else out.unionByName(part)
    return out


def p_source_tensors(spark, d):
    """Ones of the web-graph and benchmark-membership tensors (rows only)."""
    out = None
    for name in ("t_host_link_lang", "t_doc_bench_quality"):
        facts, cols = TENSORS[name]
        part = facts(spark, d).select(*cols).dropna().distinct().agg(F.lit(name).alias("name"), F.count("*").alias("nnz"))
        out = part if out is None else out.unionByName(part)
    return out


QUERIES = {
    "p_nnz": lambda s, d: te.stats(events(s, d)[0]),
    "p_entry": lambda s, d: te.entry_at(events(s, d)[0], 3, 1, 4),
    "p_fiber": lambda s, d: te.fiber(events(s, d)[0], 3, (2, 1)),
    "p_slice": lambda s, d: te.slice_at(events(s, d)[0], 2, 1),
    "p_encode": p_encode,
    "p_encode_ranged": lambda s, d: te.encode_mode_ranged(load(s, d, "orders"), "o_custkey"),
    "p_fiber_sizes": lambda s, d: te.fiber_sizes(events(s, d)[0]),
    "p_slice_sizes": lambda s, d: te.slice_sizes(events(s, d)[0]),
    "p_unfold1": _unfolded(1),
    "p_unfold2": _unfolded(2),
    "p_unfold3": _unfolded(3),
    "p_unfold_range": p_unfold_range,
    "p_fold": p_fold,
    "p_outer": p_outer,
    "p_kron": p_kron,
    "p_khatri_rao": p_khatri_rao,
    "p_kr_range": p_kr_range,
    "p_pointwise": lambda s, d: al.pointwise_rows(events(s, d)[2][1], 5),
    "p_bool_matmul": p_bool_matmul,
    "p_masks": p_masks,
    "p_coo": lambda s, d: al.to_coo(events(s, d)[2][0], RANK),
    "p_bool_sum": lambda s, d: te.bool_sum(*_two(s, d)).df,
    "p_intersect": lambda s, d: te.intersect(*_two(s, d)).df,
    "p_xor": lambda s, d: te.xor(*_two(s, d)).df,
    "p_mode_cube": lambda s, d: te.mode_cube(events(s, d)[0]),
    "p_mode_rollup": lambda s, d: events(s, d)[0].df.rollup("j", "k").agg(F.count("*").alias("cnt")),
    "p_reconstruct": p_reconstruct,
    "p_count_cp": lambda s, d: al.reconstruct_real(*events(s, d)[2], RANK),
    "p_bool_sum_m": lambda s, d: al.bool_sum_m(_small(s, d)[0], _small(s, d)[1]),
    "p_error_split": p_error_split,
    "p_quality": p_quality,
    "p_factor_density": p_factor_density,
    "p_sql_functions": p_sql_functions,
    "p_tensor_sizes": p_tensor_sizes,
    "p_source_tensors": p_source_tensors,
}

_KRF = f"a AS (SELECT n_nationkey AS idx, (7 * n_nationkey) % {SET} AS mask FROM nation), b AS (SELECT r_regionkey AS idx, (3 * r_regionkey + 1) % {SET} AS mask FROM region)"
_KR = f"WITH {_KRF} SELECT CAST(a.idx * (SELECT count(*) FROM region) + b.idx AS BIGINT) AS row, CAST(a.mask & b.mask AS BIGINT) AS mask FROM a CROSS JOIN b"
_SPLIT = f"WITH {EV}, {FACTORS}, {REC}, s AS (SELECT count(ev.i) AS nnz, count(*) FILTER (WHERE m <> 0) AS recon, count(ev.i) FILTER (WHERE m <> 0) AS hits FROM rec LEFT JOIN ev USING (i, j, k)) "


def _cube_sql() -> str:
    return f"WITH {EV} SELECT i, j, k, count(*) AS cnt FROM ev GROUP BY CUBE (i, j, k)"


ORACLES = {
    "p_nnz": f"WITH {EV}, n AS (SELECT count(*) AS c, (max(i) + 1) * (max(j) + 1) * (max(k) + 1) AS cells FROM ev) SELECT c AS nnz, CAST(cells AS BIGINT) AS cells, round(c / CAST(cells AS DOUBLE), 6) AS density, round(sqrt(c), 6) AS frobenius FROM n",
    "p_entry": f"WITH {EV} SELECT count(*) AS value FROM ev WHERE i = 3 AND j = 1 AND k = 4",
    "p_fiber": f"WITH {EV} SELECT k AS idx FROM ev WHERE i = 2 AND j = 1",
    "p_slice": f"WITH {EV} SELECT i, j, k FROM ev WHERE j = 1",
    "p_encode": "SELECT DISTINCT 1 AS mode, dense_rank() OVER (ORDER BY o_custkey) - 1 AS idx, CAST(o_custkey AS VARCHAR) AS label FROM orders UNION ALL SELECT DISTINCT 2, dense_rank() OVER (ORDER BY o_orderpriority) - 1, o_orderpriority FROM orders UNION ALL SELECT DISTINCT 3, dense_rank() OVER (ORDER BY year(o_orderdate) * 12 + month(o_orderdate)) - 1, CAST(year(o_orderdate) * 12 + month(o_orderdate) AS VARCHAR) FROM orders",
    "p_encode_ranged": "SELECT DISTINCT o_custkey AS label, dense_rank() OVER (ORDER BY o_custkey) - 1 AS idx FROM orders",
    "p_fiber_sizes": f"WITH {EV} SELECT 1 AS mode, j AS fixed1, k AS fixed2, count(*) AS cnt FROM ev GROUP BY j, k UNION ALL SELECT 2, i, k, count(*) FROM ev GROUP BY i, k UNION ALL SELECT 3, i, j, count(*) FROM ev GROUP BY i, j",
    "p_slice_sizes": f"WITH {EV} SELECT 1 AS mode, i AS fixed1, count(*) AS cnt FROM ev GROUP BY i UNION ALL SELECT 2, j, count(*) FROM ev GROUP BY j UNION ALL SELECT 3, k, count(*) FROM ev GROUP BY k",
    "p_unfold1": f"WITH {ORD} SELECT i AS row, CAST(j + k * (SELECT max(j) + 1 FROM od) AS BIGINT) AS col FROM od",
    "p_unfold2": f"WITH {ORD} SELECT j AS row, CAST(i + k * (SELECT max(i) + 1 FROM od) AS BIGINT) AS col FROM od",
    "p_unfold3": f"WITH {ORD} SELECT k AS row, CAST(i + j * (SELECT max(i) + 1 FROM od) AS BIGINT) AS col FROM od",
    "p_unfold_range": f"WITH {ORD}, u AS (SELECT i AS row, CAST(j + k * (SELECT max(j) + 1 FROM od) AS BIGINT) AS col FROM od) SELECT * FROM u WHERE col >= 7 AND col < 93",
    "p_fold": f"WITH {ORD} SELECT i, j, k FROM od",
    "p_outer": "SELECT CAST(a.n_nationkey AS BIGINT) AS i, CAST(r_regionkey AS BIGINT) AS j, CAST(b.n_nationkey AS BIGINT) AS k FROM nation a CROSS JOIN region CROSS JOIN nation b WHERE a.n_regionkey = 1 AND b.n_regionkey = 2",
    "p_kron": f"WITH {_KRF}, x AS (SELECT idx, r, mask FROM a CROSS JOIN range({RANK}) t(r) WHERE (mask >> r) & 1 = 1), y AS (SELECT idx, r, mask FROM b CROSS JOIN range({RANK}) t(r) WHERE (mask >> r) & 1 = 1) SELECT CAST(x.idx * (SELECT count(*) FROM region) + y.idx AS BIGINT) AS row, CAST(x.r * {RANK} + y.r AS BIGINT) AS col FROM x CROSS JOIN y",
    "p_khatri_rao": _KR,
    "p_kr_range": f"SELECT * FROM ({_KR}) WHERE row >= 7 AND row < 41",
    "p_pointwise": f"WITH {EV}, {FACTORS} SELECT idx, CAST(mask & 5 AS BIGINT) AS mask FROM fb",
    "p_bool_matmul": f"WITH {EV}, {FACTORS}, {REC} SELECT i, CAST(j + k * (SELECT max(j) + 1 FROM ev) AS BIGINT) AS col FROM rec WHERE m <> 0",
    "p_masks": f"WITH {ORD} SELECT i AS idx, CAST(sum(DISTINCT CAST(1 AS BIGINT) << CAST(j AS INTEGER)) AS BIGINT) AS mask FROM od GROUP BY i",
    "p_coo": f"WITH {EV}, {FACTORS} SELECT idx, CAST(r AS INTEGER) AS r FROM fa CROSS JOIN range({RANK}) t(r) WHERE (mask >> CAST(r AS INTEGER)) & 1 = 1",
    "p_bool_sum": f"WITH {NAT} SELECT DISTINCT i, j, k FROM nt WHERE prio IN ('1-URGENT', '2-HIGH')",
    "p_intersect": f"WITH {NAT} SELECT i, j, k FROM nt WHERE prio = '1-URGENT' INTERSECT SELECT i, j, k FROM nt WHERE prio = '2-HIGH'",
    "p_xor": f"WITH {NAT} SELECT i, j, k FROM nt WHERE prio IN ('1-URGENT', '2-HIGH') GROUP BY i, j, k HAVING count(DISTINCT prio) = 1",
    "p_mode_cube": _cube_sql(),
    "p_mode_rollup": f"WITH {EV} SELECT j, k, count(*) AS cnt FROM ev GROUP BY ROLLUP (j, k)",
    "p_reconstruct": f"WITH {EV}, {FACTORS}, {REC} SELECT i, j, k FROM rec WHERE m <> 0",
    "p_count_cp": f"WITH {EV}, {FACTORS}, {REC} SELECT i, j, k, CAST(bit_count(m) AS BIGINT) AS cnt FROM rec WHERE m <> 0",
    "p_bool_sum_m": f"WITH {_KRF}, u AS (SELECT * FROM a UNION ALL SELECT * FROM b) SELECT CAST(idx AS BIGINT) AS idx, CAST(bit_or(mask) AS BIGINT) AS mask FROM u GROUP BY idx",
    "p_error_split": _SPLIT + "SELECT nnz + recon - 2 * hits AS error, nnz - hits AS missed, recon - hits AS extra, hits, recon, nnz FROM s",
    "p_quality": _SPLIT + "SELECT nnz + recon - 2 * hits AS error, nnz - hits AS missed, recon - hits AS extra, hits, recon, nnz, round((nnz + recon - 2 * hits) / CAST(nnz AS DOUBLE), 6) AS relative, round(hits / CAST(recon AS DOUBLE), 6) AS precision, round(hits / CAST(nnz AS DOUBLE), 6) AS recall, round(2.0 * hits / (recon + nnz), 6) AS f1 FROM s",
    "p_factor_density": f"WITH {EV}, {FACTORS} SELECT round(avg(bit_count(mask)) / {RANK}, 6) AS density FROM fa",
    "p_sql_functions": "SELECT CAST(n_nationkey AS BIGINT) AS n, CAST(n_nationkey | 4 AS BIGINT) AS on2, CAST(n_nationkey - n_nationkey % 2 AS BIGINT) AS off0, (n_nationkey & 2) <> 0 AS hit, CAST(((n_nationkey & 15) >> 1) & 3 AS BIGINT) AS key, CAST('0x' || substr(md5(CAST(n_nationkey AS VARCHAR)), 1, 8) AS BIGINT) AS h FROM nation",
    "p_tensor_sizes": r"""SELECT 't_cust_supp_year' AS name, count(*) AS nnz FROM (SELECT DISTINCT o_custkey, l_suppkey, year(o_orderdate) FROM lineitem JOIN orders ON l_orderkey = o_orderkey)
UNION ALL SELECT 't_user_type_hour', count(*) FROM (SELECT DISTINCT user_id, event_type, date_trunc('hour', ts) FROM events)
UNION ALL SELECT 't_part_supp_month', count(*) FROM (SELECT DISTINCT l_partkey, l_suppkey, date_trunc('month', l_shipdate) FROM lineitem)
UNION ALL SELECT 't_user_prop_type', count(*) FROM (SELECT DISTINCT user_id, CAST(regexp_extract(props, '"k": *(-?\d+)', 1) AS BIGINT), event_type FROM events)
UNION ALL SELECT 't_cnat_brand_month', count(*) FROM (SELECT DISTINCT c_nationkey, p_brand, date_trunc('month', o_orderdate) FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey)
UNION ALL SELECT 't_segm_brand_qty', count(*) FROM (SELECT DISTINCT c_mktsegment, p_brand, l_quantity FROM lineitem JOIN orders ON l_orderkey = o_orderkey JOIN customer ON o_custkey = c_custkey JOIN part ON l_partkey = p_partkey WHERE l_discount >= 0.09)
UNION ALL SELECT 't_conv_turn_role', count(*) FROM (SELECT DISTINCT conv_id, turn, role FROM conversations)
UNION ALL SELECT 't_vec_dim_label', count(*) FROM (SELECT vec_id, label, unnest(embedding) AS x FROM embeddings) WHERE x > 0.1
UNION ALL SELECT 't_source_lang_word', count(*) FROM (SELECT DISTINCT source, lang, w FROM (SELECT source, lang, unnest(regexp_split_to_array(text, '[ \t\n\r]+')) AS w FROM documents) WHERE w <> '')
UNION ALL SELECT 't_user_user_hour', count(*) FROM (SELECT DISTINCT a.user_id, b.user_id, date_trunc('hour', a.ts) FROM events a JOIN events b ON date_trunc('hour', a.ts) = date_trunc('hour', b.ts) AND a.user_id <> b.user_id)""",
}
