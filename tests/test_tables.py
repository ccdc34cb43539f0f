"""Queries on hand-made tables against their twins, and jobs that must not be quadratic."""

import datetime as dt

import pytest
from helpers import SF, rows

from booltensor import registry
from booltensor.operators import baselines as ba
from booltensor.streaming import windows as sw


def twin(name, **tables):
    """The twin's rows over some tables in a folder."""
    import duckdb

    con = duckdb.connect()
    for t, path in tables.items():
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM '{path}'")
    return rows(con.execute(registry.ORACLES[name]).df())


def some_events(folder, found):
    """events.parquet of (second, user, type), from 1 January 2024."""
    import pandas as pd

    at = [pd.Timestamp("2024-01-01") + dt.timedelta(microseconds=round(s * 1_000_000)) for s, _, _ in found]
    frame = pd.DataFrame({"event_id": range(len(found)), "ts": pd.Series(at).astype("datetime64[us]"), "user_id": [u for _, u, _ in found], "event_type": [k for _, _, k in found]})
    frame.to_parquet(folder / "events.parquet")
    return f"{folder}/events.parquet"


def test_windows_go_by_the_nearest_second(spark, tmp_path):
    found = [(21599.4, 1, "view"), (21599.5, 1, "view"), (21599.7, 2, "view"), (21600.0, 2, "click"), (43200.5, 1, "view"), (43199.499999, 3, "click")]
    path = some_events(tmp_path, found)
    assert rows(registry.QUERIES["s_tumbling"](spark, str(tmp_path)).toPandas()) == twin("s_tumbling", events=path)


def test_co_activity_compares_near_events_only(spark, tmp_path):
    """Events at the ends of slots and ten minutes apart to the microsecond; equal types are cut into slots before they meet."""
    found = [(s + 600 * k, u, kind) for k in range(3) for s in (0, 0.000001, 599.999999, 300) for u, kind in ((1, "view"), (2, "view"), (3, "click"))]
    path = some_events(tmp_path, found)
    got = registry.QUERIES["s_co_activity"](spark, str(tmp_path))
    assert rows(got.toPandas()) == twin("s_co_activity", events=path)
    many = spark.range(60_000).selectExpr("id AS user_id", "'view' AS event_type", "timestamp_seconds(id * 3600) AS ts")
    assert sw.co_activity(many).count() == 0
    assert "slot" in sw.co_activity(many)._jdf.queryExecution().optimizedPlan().toString()


def test_pairs_of_users_are_counted_without_being_written(spark, monkeypatch, tmp_path):
    from booltensor.sources import tables

    path = some_events(tmp_path, [(s, u, "view") for s, u in ((0, 1), (1, 1), (2, 2), (3600, 1), (7200, 1), (7201, 2), (7202, 3))] + [(9, None, "view")])
    facts, cols = tables.TENSORS["t_user_user_hour"]
    assert tables.ones(spark, str(tmp_path), "t_user_user_hour").first().nnz == facts(spark, str(tmp_path)).select(*cols).distinct().count() == 8
    assert path and "Join" not in tables.ones(spark, str(tmp_path), "t_user_user_hour")._jdf.queryExecution().optimizedPlan().toString()


def plain_association(ones, rank, tau):
    """Masks of greedy cover over all columns, cell by cell."""
    of = {}
    for r, c in ones:
        of.setdefault(c, set()).add(r)
    patterns = {p: {q for q in of if len(of[p] & of[q]) / len(of[p]) >= tau} for p in of}
    covered, masks = set(), {}
    for n in range(rank):
        best = None
        for p, cols in sorted(patterns.items()):
            gain = {r: sum((1 if (r, q) in ones else -1) for q in cols if (r, q) not in covered) for r in {r for q in cols for r in of[q]}}
            gain = {r: g for r, g in gain.items() if g > 0}
            if gain and (best is None or sum(gain.values()) > best[0]):
                best = (sum(gain.values()), p, gain)
        if best is None:
            break
        for r in best[2]:
            masks[r] = masks.get(r, 0) | 1 << n
        covered |= {(r, q) for r in best[2] for q in patterns[best[1]]}
    return masks


def test_association_by_classes_of_columns(spark):
    import random

    rnd = random.Random(2)
    shapes = [set(rnd.sample(range(6), rnd.randrange(1, 6))) for _ in range(5)]
    ones = {(r, c) for c in range(25) for r in shapes[c % 5] if c < 20 or rnd.random() < 0.7}
    u = spark.createDataFrame(sorted(ones), "row long, col long")
    got = {x.idx: x.mask for x in ba.association_factor(u, 6, 3).collect() if x.mask}
    assert got == plain_association(ones, 3, 0.7)
    wide = spark.range(90_000).selectExpr("id % 3 AS row", "id div 3 AS col")  # 30 000 equal columns
    assert [x.mask for x in ba.association_factor(wide, 3, 2).orderBy("idx").collect()] == [1, 1, 1]


@pytest.mark.parametrize("name", ["c_ranges", "c_blocks", "c_block_census", "c_blocks_udtf", "c_groups", "g_random", "g_planted", "g_destructive", "g_additive", "m_models", "m_speedup"])
def test_moved_queries_follow_their_table(spark, tmp_path, name):
    """With fewer facts, other rows, those of the twin."""
    paths = {}
    for t, keep in (("orders", "o_orderpriority <> '5-LOW' AND o_orderdate < '1998-01-01'"), ("lineitem", "l_quantity < 20"), ("events", "event_type <> 'error' AND ts < '2024-01-11'"), ("customer", "true"), ("supplier", "true")):
        spark.read.parquet(f"{SF}/{t}.parquet").filter(keep).write.parquet(paths.setdefault(t, f"{tmp_path}/{t}.parquet"))
    got = rows(registry.QUERIES[name](spark, str(tmp_path)).toPandas())
    assert got == twin(name, **{t: f"{p}/*.parquet" for t, p in paths.items()})
    assert got != rows(registry.QUERIES[name](spark, SF).toPandas())


def test_pairs_of_events_equal_the_pairs_written_out(spark, tmp_path):
    """Users of an hour, with repeats, a user alone and nulls: the sizes, numbers and ones are those of the joined pairs."""
    from booltensor.operators.tensor import from_facts
    from booltensor.sources import tables

    at = [(1, "00:05"), (1, "00:10"), (2, "00:59"), (3, "00:00"), (2, "01:00"), (5, "01:30"), (9, "02:00"), (9, "02:10"), (None, "00:20"), (4, None), (7, None)]
    e = spark.createDataFrame([(u, h and f"2024-01-01 {h}:00") for u, h in at], "user_id long, ts string")
    e.selectExpr("user_id", "cast(ts AS timestamp) AS ts", "'view' AS event_type", "'{}' AS props").write.parquet(f"{tmp_path}/events.parquet")
    facts, cols = tables.TENSORS["t_user_user_hour"]
    want, dicts = from_facts(facts(spark, str(tmp_path)), cols)
    got, own = tables.tensor(spark, str(tmp_path), "t_user_user_hour")
    assert got.dims == want.dims == (4, 4, 2) and got.count() == want.count() == 8
    assert sorted(map(tuple, got.df.collect())) == sorted(map(tuple, want.df.collect()))
    assert all(sorted(map(tuple, a.collect())) == sorted(map(tuple, b.collect())) for a, b in zip(own, dicts, strict=True))
    with tables.held_tensor(spark, str(tmp_path), "t_user_user_hour") as t:
        assert t.is_cached and t.count() == 8
    assert not t.is_cached
    with tables.held_tensor(spark, str(tmp_path), "t_user_type_hour") as t:
        plain = tables.tensor(spark, str(tmp_path), "t_user_type_hour")[0]
        assert t.dims == plain.dims and sorted(map(tuple, t.df.collect())) == sorted(map(tuple, plain.df.collect()))
