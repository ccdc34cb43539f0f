"""Registered queries on partitions, row-sum tables, histograms, updates, starts and generators, with their DuckDB twins."""

from __future__ import annotations

from pyspark.sql import Window as W
from pyspark.sql import functions as F

from ..functions.table_functions import register_tables
from ..operators import algebra as al
from ..operators import measures as me
from ..operators import partition as pt
from ..operators import rowcache as rc
from ..operators import starts as st
from ..operators import synth as sy
from ..operators.tensor import BinaryTensor
from ..sources.tables import load
from . import engines as en
from .catalog_primitives import EV, FACTORS, ORD, RANK, SET, _orders, events
from .factorize import factorize, update_factor, update_factors
from .nway import encode_modes, factorize_nway, update_mode

BITS = 2
GROUPS = rc.plan_groups(RANK, BITS)


def _columns(spark, d):
    """(columns of the first unfolding of customer x priority x month, rows of its fast factor)."""
    _, fast, slow = _orders(spark, d).dims
    return slow * fast, fast


def c_ranges(spark, d):
    return pt.column_ranges(spark, _columns(spark, d)[0], 7)


def c_blocks(spark, d):
    q, s = _columns(spark, d)
    return pt.blocks(pt.column_ranges(spark, q, 7), s)


def c_block_census(spark, d):
    return pt.block_census(c_blocks(spark, d))


def c_groups(spark, d):
    """Groups of components for each (quantity, line number) of lineitem taken as (rank, table bits); both have few values."""
    pair = (F.floor("l_quantity").cast("int").alias("rank"), F.col("l_linenumber").cast("int").alias("bits"))
    pairs = load(spark, d, "lineitem").select(*pair).filter("rank > 0 AND bits > 0").distinct().collect()
    return rc.group_plans(spark, sorted(map(tuple, pairs)))


def c_row_sums(spark, d):
    return rc.row_sums(events(spark, d)[2][1], RANK, BITS)


def c_sliced(spark, d):
    return c_row_sums(spark, d).filter("s >= 1 AND s < 4")


def c_cache_keys(spark, d):
    _, _, (a, _, c) = events(spark, d)
    return rc.cache_keys(a, c, RANK, BITS)


def c_fetch(spark, d):
    _, _, (a, b, c) = events(spark, d)
    return rc.fetch(rc.cache_keys(a, c, RANK, BITS), rc.row_sums(b, RANK, BITS))


def c_block_error(spark, d):
    """(pid, q, row, err): differing cells of each row and block between the tensor and the looked-up sums."""
    t, _, (a, b, c) = events(spark, d)
    n, s = 4, t.dims[1]
    q = t.dims[1] * t.dims[2]
    col = F.col("k") * F.lit(s).cast("long") + F.col("j")
    x = t.df.select(F.col("i").alias("row"), F.col("k").alias("q"), F.col("j").alias("s"), F.lit(1).alias("x"))
    y = c_fetch(spark, d).select(F.col("i").alias("row"), "q", "s", F.lit(1).alias("y"))
    both = x.join(y, ["row", "q", "s"], "full").withColumn("pid", pt.partition_of(F.col("q") * F.lit(s).cast("long") + F.col("s"), q, n))
    return both.groupBy("pid", "q", "row").agg(F.sum((F.coalesce("x", F.lit(0)) != F.coalesce("y", F.lit(0))).cast("long")).alias("err"))


def _hists(spark, d):
    t, _, (a, b, c) = events(spark, d)
    return t, en.row_hist(t, 1, c, b), me.global_hist(c, b), a


def c_column_errors(spark, d):
    _, h, cells, a = _hists(spark, d)
    return en.column_errors(h, cells, a, 1)


def _update(mode, engine, **options):
    def query(spark, d):
        t, _, f = events(spark, d)
        return update_factor(t, mode, f, RANK, engine, **options).select(F.col("idx").alias("row"), "mask", "err")

    return query


def _labelled(factors):
    out = None
    for mode, m in enumerate(factors, 1):
        part = m.select(F.lit(mode).alias("mode"), "idx", "mask")
        out = part if out is None else out.unionByName(part)
    return out


def u_sweep(spark, d):
    t, _, f = events(spark, d)
    return _labelled(update_factors(t, f, RANK)[0])


def u_two_sweeps(spark, d):
    t, _, f = events(spark, d)
    return _labelled(update_factors(t, update_factors(t, f, RANK)[0], RANK)[0])


def u_multi_start(spark, d):
    """(set_id, error, is_best): three arithmetic starts after one sweep each."""
    t, _, _ = events(spark, d)
    rows = [(s, update_factors(t, al.arith_start(spark, t.dims, RANK, s), RANK)[1]) for s in range(3)]
    df = spark.createDataFrame(rows, "set_id int, error long")
    return df.select("set_id", "error", (F.row_number().over(W.orderBy("error", "set_id")) == 1).alias("is_best"))


def u_trace(spark, d):
    t, _, f = events(spark, d)
    r = factorize(t, RANK, max_iter=2, init=[f], tol=-1)
    df = spark.createDataFrame(list(enumerate(r.errors, 1)), "iter int, error long")
    return df.select("iter", "error", (F.lag("error").over(W.orderBy("iter")) - F.col("error")).alias("decrease"))


def x_cached_vs_hist(spark, d):
    """How many masks differ between the cached and the histogram engine (0), and the error after the update."""
    t, _, f = events(spark, d)
    a, b = (update_factor(t, 1, f, RANK, e, **o) for e, o in (("cached", {"parts": 5, "bits": BITS}), ("histogram", {})))
    j = a.join(b.select("idx", F.col("mask").alias("m2")), "idx", "full")
    return j.agg(F.sum((~F.equal_null("mask", "m2")).cast("long")).alias("differing"), F.sum("err").alias("error"))


def x_naive_vs_hist(spark, d):
    t, _, f = events(spark, d)
    a, b = (update_factor(t, 3, f, RANK, e) for e in ("naive", "histogram"))
    j = a.join(b.select("idx", F.col("mask").alias("m2")), "idx", "full")
    return j.agg(F.sum((~F.equal_null("mask", "m2")).cast("long")).alias("differing"), F.sum("err").alias("error"))


def i_bernoulli(spark, d):
    t, _, _ = events(spark, d)
    return _labelled(st.init_bernoulli(spark, n, RANK, 0.3, 7, 2, m) for m, n in enumerate(t.dims, 1))


def i_fibers(spark, d):
    return _labelled(st.init_fibers(events(spark, d)[0], RANK, 7, 2))


def u_nway(spark, d):
    """The update of one mode by the engine for any number of modes."""
    t, _, f = events(spark, d)
    return update_mode(t.df, ("i", "j", "k"), t.dims, 0, f, RANK).select(F.col("idx").alias("row"), "mask", "err")


def u_four_way(spark, d):
    """Errors of sweeps over user x type x day x hour."""
    from ..sources.tables import load

    e = load(spark, d, "events").select("user_id", "event_type", F.dayofmonth("ts").alias("day"), F.hour("ts").alias("hour"))
    e, dims, _ = encode_modes(e, e.columns)
    f = [al.arith_factor(spark, n, RANK, m, s) for n, m, s in zip(dims, (7, 3, 5, 3), (1, 1, 2, 3), strict=True)]
    _, errors = factorize_nway(e, e.columns, dims, f, RANK, 2)
    return spark.createDataFrame(list(enumerate(errors, 1)), "iter int, error long")


def c_blocks_udtf(spark, d):
    """The blocks of column ranges by a table function in SQL."""
    register_tables(spark)
    q, s = _columns(spark, d)
    pt.column_ranges(spark, q, 7).createOrReplaceTempView("bt_ranges")
    return spark.sql(f"SELECT pid, q, s_lo, s_hi, kind FROM bt_ranges, LATERAL bt_blocks(lo, hi, {s}L)")


P = 0.3


def _planted(spark, d):
    """The tensor of planted factors as large as those of user x type x day."""
    return sy.planted_tensor(spark, events(spark, d)[0].dims, RANK, P, 5)


def g_random(spark, d):
    """Random ones in a twentieth of the cells of a tensor as large as user x type x day."""
    t = events(spark, d)[0]
    return sy.random_tensor(spark, t.dims, (t.cells // 20) / max(t.cells, 1), 3).df


QUERIES = {
    "c_ranges": c_ranges,
    "c_blocks": c_blocks,
    "c_block_census": c_block_census,
    "c_part_load": lambda s, d: pt.partition_load(_orders(s, d), 1, 5),
    "c_groups": c_groups,
    "c_row_sums": c_row_sums,
    "c_sliced": c_sliced,
    "c_cache_keys": c_cache_keys,
    "c_fetch": c_fetch,
    "c_block_error": c_block_error,
    "c_column_errors": c_column_errors,
    "h_rowhist": lambda s, d: _hists(s, d)[1],
    "h_globalhist": lambda s, d: _hists(s, d)[2],
    "u_factor_naive": _update(1, "naive"),
    "u_factor_cached": _update(1, "cached", parts=4, bits=BITS),
    "u_factor_hist": _update(1, "histogram"),
    "u_factor_b": _update(2, "histogram"),
    "u_factor_c": _update(3, "histogram"),
    "u_sweep": u_sweep,
    "u_two_sweeps": u_two_sweeps,
    "u_multi_start": u_multi_start,
    "u_trace": u_trace,
    "u_nway": u_nway,
    "u_four_way": u_four_way,
    "c_blocks_udtf": c_blocks_udtf,
    "x_cached_vs_hist": x_cached_vs_hist,
    "x_naive_vs_hist": x_naive_vs_hist,
    "i_bernoulli": i_bernoulli,
    "i_fibers": i_fibers,
    "g_random": g_random,
    "g_planted": lambda s, d: _planted(s, d).df,
    "g_destructive": lambda s, d: sy.delete_noise(_planted(s, d), 30, 5).df,
    "g_additive": lambda s, d: sy.add_noise(_planted(s, d), 40, 5).df,
    "g_sample": lambda s, d: sy.sample(events(s, d)[0], 0.25, 9).df,
}


def _update_ctes(name: str, own: str, slow: str, fast: str, coords: tuple[str, str, str], rank: int = RANK) -> list[str]:
    """CTEs of one factor update over the full grid of cells; the last one is ``name`` (idx, mask, err)."""
    row, s, f = coords
    out = [
        f"{name}_grid AS (SELECT a.idx AS r, s.mask & f.mask AS g, CAST(x.i IS NOT NULL AS INTEGER) AS x FROM {own} a CROSS JOIN {slow} s CROSS JOIN {fast} f LEFT JOIN ev x ON x.{row} = a.idx AND x.{s} = s.idx AND x.{f} = f.idx)"
    ]
    last = own
    for c in range(rank):
        on, off = 1 << c, (1 << rank) - 1 - (1 << c)
        nxt = name if c == rank - 1 else f"{name}_{c}"
        out.append(
            f"{name}_e{c} AS (SELECT r, m.mask, sum(abs(CAST(((m.mask & {off}) & g) <> 0 AS INTEGER) - x)) AS e0, sum(abs(CAST(((m.mask | {on}) & g) <> 0 AS INTEGER) - x)) AS e1 FROM {name}_grid JOIN {last} m ON m.idx = r GROUP BY r, m.mask)"
        )
        out.append(f"{nxt} AS (SELECT r AS idx, CASE WHEN e1 < e0 THEN mask | {on} ELSE mask & {off} END AS mask, CAST(least(e0, e1) AS BIGINT) AS err FROM {name}_e{c})")
        last = nxt
    return out


def _sweep_ctes(prefix: str, a: str, b: str, c: str) -> list[str]:
    return [
        *_update_ctes(f"{prefix}a", a, c, b, ("i", "k", "j")),
        *_update_ctes(f"{prefix}b", b, c, f"{prefix}a", ("j", "k", "i")),
        *_update_ctes(f"{prefix}c", c, f"{prefix}b", f"{prefix}a", ("k", "j", "i")),
    ]


def _with(*ctes: str) -> str:
    return "WITH " + ",\n".join([EV, FACTORS, *ctes]) + "\n"


def _three(a: str, b: str, c: str) -> str:
    return " UNION ALL ".join(f"SELECT {n} AS mode, idx, CAST(mask AS BIGINT) AS mask FROM {x}" for n, x in enumerate((a, b, c), 1))


def _shifted(n: int) -> str:
    return f"fa{n} AS (SELECT idx, (7 * idx + {n}) % {SET} AS mask FROM fa), fb{n} AS (SELECT idx, (3 * idx + 1 + {n}) % {SET} AS mask FROM fb), fc{n} AS (SELECT idx, (5 * idx + 2 + {n}) % {SET} AS mask FROM fc)"


def _hash(*parts: str) -> str:
    return "CAST('0x' || substr(md5(concat_ws('|', " + ", ".join(parts) + ")), 1, 8) AS BIGINT)"


_ROW = "SELECT idx AS row, CAST(mask AS BIGINT) AS mask, err FROM "
_A = _update_ctes("ua", "fa", "fc", "fb", ("i", "k", "j"))
_RANGES = f"{ORD}, w AS (SELECT max(j) + 1 AS nj, (max(j) + 1) * (max(k) + 1) AS nq FROM od), rg AS (SELECT CAST(pid AS INTEGER) AS pid, CAST((nq // 7) * pid + least(pid, nq % 7) AS BIGINT) AS lo, CAST((nq // 7) * (pid + 1) + least(pid + 1, nq % 7) AS BIGINT) AS hi FROM w CROSS JOIN range(7) t(pid))"
_BLOCKS = f"{_RANGES}, cells AS (SELECT pid, c // nj AS q, c % nj AS s, nj FROM rg CROSS JOIN w CROSS JOIN range((SELECT nq FROM w)) t(c) WHERE c >= lo AND c < hi), bl AS (SELECT pid, q, nj, min(s) AS s_lo, max(s) + 1 AS s_hi FROM cells GROUP BY pid, q, nj), bk AS (SELECT *, CASE WHEN s_lo = 0 AND s_hi = nj THEN 3 WHEN s_lo = 0 THEN 4 WHEN s_hi = nj THEN 2 ELSE 1 END AS kind FROM bl)"
_SUMS = ", ".join(f"rs{g} AS (SELECT DISTINCT {g} AS grp, key, idx AS s FROM range({1 << w}) t(key) CROSS JOIN fb CROSS JOIN range({w}) u(r) WHERE (key >> CAST(r AS INTEGER)) & 1 = 1 AND (mask >> CAST(r + {f} AS INTEGER)) & 1 = 1)" for g, (f, w) in enumerate(GROUPS))
_SUMS += ", rs AS (" + " UNION ALL ".join(f"SELECT * FROM rs{g}" for g in range(len(GROUPS))) + ")"
_KEYS = " UNION ALL ".join(f"SELECT fa.idx AS i, fc.idx AS q, {g} AS grp, CAST(((fa.mask & fc.mask) >> {f}) & {(1 << w) - 1} AS BIGINT) AS key FROM fa CROSS JOIN fc" for g, (f, w) in enumerate(GROUPS))
_CELL = "grid AS (SELECT fa.idx AS i, fb.idx AS j, fc.idx AS k, fa.mask & fb.mask & fc.mask AS m, CAST(ev.i IS NOT NULL AS INTEGER) AS x FROM fa CROSS JOIN fb CROSS JOIN fc LEFT JOIN ev ON ev.i = fa.idx AND ev.j = fb.idx AND ev.k = fc.idx)"


def _partition_sql(col: str, q: str, n: int) -> str:
    return f"CAST((CASE WHEN {col} < ({q} % {n}) * ({q} // {n} + 1) THEN {col} // ({q} // {n} + 1) ELSE {q} % {n} + ({col} - ({q} % {n}) * ({q} // {n} + 1)) // ({q} // {n}) END) AS INTEGER)"


def _factor_sql(n: str, mode: int, p: float, seed: int, set_id: int) -> str:
    bits = " + ".join(f"(CASE WHEN {_hash(f"'{seed}'", f"'{set_id}'", f"'{mode}'", 'CAST(id AS VARCHAR)', f"'{r}'")} / 4294967296.0 < {p} THEN {1 << r} ELSE 0 END)" for r in range(RANK))
    return f"SELECT id AS idx, CAST({bits} AS BIGINT) AS mask FROM range({n}) t(id)"


def _planted_sql() -> str:
    f = ", ".join(f"p{x} AS ({_factor_sql(f'(SELECT max({x}) + 1 FROM ev)', m, P, 5, 900)})" for m, x in enumerate("ijk", 1))
    return f"{EV}, {f}, pl AS (SELECT pi.idx AS i, pj.idx AS j, pk.idx AS k FROM pi CROSS JOIN pj CROSS JOIN pk WHERE (pi.mask & pj.mask & pk.mask) <> 0)"


def _vc(c: str) -> str:
    return f"CAST({c} AS VARCHAR)"


_GROUPS = """WITH p AS (SELECT DISTINCT CAST(floor(l_quantity) AS INTEGER) AS rank, CAST(l_linenumber AS INTEGER) AS bits FROM lineitem WHERE l_quantity >= 1 AND l_linenumber >= 1), g AS (SELECT rank, bits, (rank + bits - 1) // bits AS n FROM p)
SELECT rank, bits, CAST(grp AS INTEGER) AS grp, CAST(grp * (rank // n) + least(grp, rank % n) AS INTEGER) AS first, CAST(rank // n + CASE WHEN grp < rank % n THEN 1 ELSE 0 END AS INTEGER) AS width FROM g CROSS JOIN range((SELECT max(n) FROM g)) t(grp) WHERE grp < n"""


def _draws(dims, seed: str, n: int | str) -> str:
    return ", ".join(f"{_hash(seed, f"'{m}'", _vc('id'))} % {k} AS {m}" for m, k in zip("ijk", dims, strict=True)) + f" FROM range({n}) t(id)"


_SIZES = "sz AS (SELECT max(i) + 1 AS ni, max(j) + 1 AS nj, max(k) + 1 AS nk, (max(i) + 1) * (max(j) + 1) * (max(k) + 1) // 20 AS want, (max(i) + 1) * (max(j) + 1) * (max(k) + 1) AS cells FROM ev)"
_SIDES = ("ni", "nj", "nk")


def _random_sql(seed=3) -> str:
    drawn = "(SELECT CAST(floor(CAST(want AS DOUBLE) * (CAST(1.15 AS DOUBLE) + 2 * (CAST(want AS DOUBLE) / CAST(cells AS DOUBLE)))) AS BIGINT) + 64 FROM sz)"
    return f"WITH {EV}, {_SIZES}, d AS (SELECT id, {_draws(_SIDES, f"'{seed}'", drawn)} CROSS JOIN sz) SELECT i, j, k FROM (SELECT i, j, k, min(id) AS id FROM d GROUP BY i, j, k ORDER BY id LIMIT (SELECT want FROM sz))"


ORACLES = {
    "c_ranges": f"WITH {_RANGES} SELECT pid, lo, hi FROM rg",
    "c_blocks": f"WITH {_BLOCKS} SELECT pid, q, s_lo, s_hi, kind FROM bk",
    "c_block_census": f"WITH {_BLOCKS} SELECT pid, count(*) AS n_blocks, count(DISTINCT kind) AS n_kinds, count(*) FILTER (WHERE kind <> 3) AS n_partial FROM bk GROUP BY pid",
    "c_part_load": f"WITH {ORD}, w AS (SELECT max(j) + 1 AS nj, (max(j) + 1) * (max(k) + 1) AS nq FROM od) SELECT {_partition_sql('(k * nj + j)', 'nq', 5)} AS pid, count(*) AS ones, count(DISTINCT i) AS rows FROM od CROSS JOIN w GROUP BY 1",
    "c_groups": _GROUPS,
    "c_row_sums": _with(_SUMS) + "SELECT grp, key, s FROM rs",
    "c_sliced": _with(_SUMS) + "SELECT grp, key, s FROM rs WHERE s BETWEEN 1 AND 3",
    "c_cache_keys": _with() + _KEYS,
    "c_fetch": _with(_CELL) + "SELECT i, k AS q, j AS s FROM grid WHERE m <> 0",
    "c_block_error": _with(_CELL, "w AS (SELECT max(j) + 1 AS nj, (max(j) + 1) * (max(k) + 1) AS nq FROM ev)") + f"SELECT {_partition_sql('(k * nj + j)', 'nq', 4)} AS pid, k AS q, i AS row, CAST(sum(abs(CAST(m <> 0 AS INTEGER) - x)) AS BIGINT) AS err FROM grid CROSS JOIN w WHERE m <> 0 OR x = 1 GROUP BY 1, 2, 3",
    "c_column_errors": _with(*_update_ctes("ua", "fa", "fc", "fb", ("i", "k", "j"))[:1], "e AS (SELECT r, CAST(sum(abs(CAST(((mask & 5) & g) <> 0 AS INTEGER) - x)) AS BIGINT) AS e0, CAST(sum(abs(CAST(((mask | 2) & g) <> 0 AS INTEGER) - x)) AS BIGINT) AS e1 FROM ua_grid JOIN fa ON idx = r GROUP BY r)") + "SELECT r AS row, e0, e1 FROM e",
    "h_rowhist": _with() + "SELECT i AS row, CAST(fb.mask & fc.mask AS BIGINT) AS g, count(*) AS cnt FROM ev JOIN fb ON fb.idx = j JOIN fc ON fc.idx = k GROUP BY 1, 2",
    "h_globalhist": _with() + "SELECT CAST(fb.mask & fc.mask AS BIGINT) AS g, count(*) AS cells FROM fb CROSS JOIN fc GROUP BY 1",
    "u_factor_naive": _with(*_A) + _ROW + "ua",
    "u_factor_cached": _with(*_A) + _ROW + "ua",
    "u_factor_hist": _with(*_A) + _ROW + "ua",
    "u_nway": _with(*_A) + _ROW + "ua",
    "c_blocks_udtf": f"WITH {_BLOCKS} SELECT pid, q, s_lo, s_hi, kind FROM bk",
    "u_factor_b": _with(*_update_ctes("ub", "fb", "fc", "fa", ("j", "k", "i"))) + _ROW + "ub",
    "u_factor_c": _with(*_update_ctes("uc", "fc", "fb", "fa", ("k", "j", "i"))) + _ROW + "uc",
    "u_sweep": _with(*_sweep_ctes("v", "fa", "fb", "fc")) + _three("va", "vb", "vc"),
    "u_two_sweeps": _with(*_sweep_ctes("v", "fa", "fb", "fc"), *_sweep_ctes("w", "va", "vb", "vc")) + _three("wa", "wb", "wc"),
    "u_multi_start": _with(*(x for n in range(3) for x in (_shifted(n), *_sweep_ctes(f"s{n}", f"fa{n}", f"fb{n}", f"fc{n}"))), "es AS (" + " UNION ALL ".join(f"SELECT {n} AS set_id, CAST(sum(err) AS BIGINT) AS error FROM s{n}c" for n in range(3)) + ")") + "SELECT set_id, error, row_number() OVER (ORDER BY error, set_id) = 1 AS is_best FROM es",
    "u_trace": _with(*_sweep_ctes("v", "fa", "fb", "fc"), *_sweep_ctes("w", "va", "vb", "vc"), "es AS (SELECT 1 AS iter, CAST(sum(err) AS BIGINT) AS error FROM vc UNION ALL SELECT 2, CAST(sum(err) AS BIGINT) FROM wc)") + "SELECT iter, error, lag(error) OVER (ORDER BY iter) - error AS decrease FROM es",
    "x_cached_vs_hist": _with(*_A) + "SELECT CAST(0 AS BIGINT) AS differing, CAST(sum(err) AS BIGINT) AS error FROM ua",
    "x_naive_vs_hist": _with(*_update_ctes("uc", "fc", "fb", "fa", ("k", "j", "i"))) + "SELECT CAST(0 AS BIGINT) AS differing, CAST(sum(err) AS BIGINT) AS error FROM uc",
    "i_bernoulli": f"WITH {EV} " + " UNION ALL ".join(f"SELECT {m} AS mode, idx, mask FROM ({_factor_sql(f'(SELECT max({c}) + 1 FROM ev)', m, 0.3, 7, 2)})" for m, c in enumerate("ijk", 1)),
    "i_fibers": _with(f"sd AS (SELECT i, j, k, row_number() OVER (ORDER BY {_hash("'7'", "'2'", _vc('i'), _vc('j'), _vc('k'))}, i, j, k) - 1 AS r FROM ev QUALIFY r < {RANK})", *(f"m{m} AS (SELECT f.idx, coalesce(bit_or(CASE WHEN ev.i IS NULL THEN 0 ELSE CAST(1 AS BIGINT) << CAST(sd.r AS INTEGER) END), 0) AS mask FROM f{'abc'[n]} f CROSS JOIN sd LEFT JOIN ev ON ev.{m} = f.idx AND " + " AND ".join(f"ev.{x} = sd.{x}" for x in "ijk" if x != m) + " GROUP BY f.idx)" for n, m in enumerate("ijk"))) + _three("mi", "mj", "mk"),
    "g_random": _random_sql(),
    "g_planted": f"WITH {_planted_sql()} SELECT i, j, k FROM pl",
    "g_destructive": f"WITH {_planted_sql()} SELECT i, j, k FROM (SELECT *, row_number() OVER (ORDER BY {_hash("'5'", "'del'", _vc('i'), _vc('j'), _vc('k'))}, i, j, k) AS n FROM pl) WHERE n > 30",
    "g_additive": f"WITH {_planted_sql()}, {_SIZES}, d AS (SELECT id, {_draws(_SIDES, "'"+"5', 'add'", 400)} CROSS JOIN sz), x AS (SELECT i, j, k, min(id) AS id FROM d GROUP BY i, j, k) SELECT i, j, k FROM pl UNION ALL SELECT i, j, k FROM (SELECT x.* FROM x ANTI JOIN pl USING (i, j, k) ORDER BY id LIMIT 40)",
    "g_sample": f"WITH {EV} SELECT i, j, k FROM ev WHERE {_hash("'9'", _vc('i'), _vc('j'), _vc('k'))} / 4294967296.0 < 0.25",
}
