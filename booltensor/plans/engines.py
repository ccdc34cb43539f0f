"""Three engines for one factor update; they give the same masks.

A row of the factor is decided bit by bit: bit c is set if that leaves fewer differing cells in the row, given its other
bits (ties: cleared). ``naive`` spells out every row of the Khatri-Rao product; ``cached`` looks OR-sums of factor rows up
over column ranges; ``histogram`` needs only, for each row, how many of its ones meet each common mask of the other two
factors, and how many cells in all do.
"""

from __future__ import annotations

import functools

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import bit, meet, with_bit, without_bit
from ..functions.session import LOCAL_ROWS, hold
from ..operators.algebra import khatri_rao
from ..operators.lattice import DENSE_RANK, common_masks, dense, subset_sums
from ..operators.measures import attach, global_hist, mask_hist
from ..operators.pairs import PairTensor, pair_row_hist
from ..operators.partition import engine_layout
from ..operators.rowcache import RowSums
from ..operators.tensor import BinaryTensor, role_columns

NAIVE_CELLS = 20_000_000
SHORT, KNOWN = 16, 100_000  # common masks of a row up to which its decision is kept, decisions kept in a task


def _dims(t: BinaryTensor) -> dict[str, int]:
    return dict(zip("ijk", t.dims, strict=True))


def row_hist(t: BinaryTensor, mode: int, slow: DataFrame, fast: DataFrame) -> DataFrame:
    """(row, g, cnt): how many ones of each row meet common mask g of the two other factors. Counted in each task first, so a row of any size shuffles at most 2^rank rows a task."""
    if isinstance(t, PairTensor):
        return pair_row_hist(t, mode, slow, fast)
    row, s, f = role_columns(mode)
    d = _dims(t)
    ones = attach(attach(t.df, slow, s, "ms", d[s]), fast, f, "mf", d[f])
    return ones.groupBy(F.col(row).alias("row"), meet(F.col("ms"), F.col("mf")).alias("g")).agg(F.count("*").alias("cnt"))


def column_errors(hist: DataFrame, cells: DataFrame, masks: DataFrame, c: int) -> DataFrame:
    """(row, e0, e1): differing cells of each row with bit ``c`` cleared and set, from histograms."""
    m = masks.select(F.col("idx").alias("row"), without_bit(F.col("mask"), c).alias("a0"), with_bit(F.col("mask"), c).alias("a1"))
    hit = lambda a: (meet(F.col(a), F.col("g")) != 0).cast("long")
    own = m.join(hist, "row", "left").groupBy("row", "a0", "a1").agg(F.coalesce(F.sum("cnt"), F.lit(0)).alias("nnz"), F.coalesce(F.sum(F.col("cnt") * hit("a0")), F.lit(0)).alias("h0"), F.coalesce(F.sum(F.col("cnt") * hit("a1")), F.lit(0)).alias("h1"))
    kinds = m.select("a0", "a1").distinct().crossJoin(cells).groupBy("a0", "a1").agg(F.sum(F.col("cells") * hit("a0")).alias("c0"), F.sum(F.col("cells") * hit("a1")).alias("c1"))
    return own.join(kinds, ["a0", "a1"]).select("row", (F.col("nnz") + F.col("c0") - 2 * F.col("h0")).alias("e0"), (F.col("nnz") + F.col("c1") - 2 * F.col("h1")).alias("e1"))


def apply_column(masks: DataFrame, errors: DataFrame, c: int, tie: str = "zero") -> DataFrame:
    """Masks with bit ``c`` as the errors say; equal errors clear it, or keep it with tie="keep"."""
    m = masks.join(errors.withColumnRenamed("row", "idx"), "idx")
    new = F.when(F.col("e1") < F.col("e0"), with_bit(F.col("mask"), c)).otherwise(without_bit(F.col("mask"), c))
    return m.select("idx", (F.when(F.col("e1") == F.col("e0"), F.col("mask")).otherwise(new) if tie == "keep" else new).alias("mask"))


def update_naive(t: BinaryTensor, mode: int, masks: DataFrame, slow: DataFrame, fast: DataFrame, rank: int, tie: str = "zero") -> DataFrame:
    """(idx, mask, err) by the definition: all rows of the Khatri-Rao product against all rows of the tensor, for each bit. Refused beyond NAIVE_CELLS cells."""
    row, s, f = role_columns(mode)
    d = _dims(t)
    if t.cells > NAIVE_CELLS:
        raise ValueError(f"the naive engine writes out every cell; {t.cells} are too many")
    kr = khatri_rao(slow, fast, d[f])
    x = t.df.select(F.col(row).alias("row"), (F.col(s) * F.lit(d[f]).cast("long") + F.col(f)).alias("col"), F.lit(1).alias("x"))
    now, errors = masks, None
    for c in range(rank):
        m = now.select(F.col("idx").alias("row"), without_bit(F.col("mask"), c).alias("a0"), with_bit(F.col("mask"), c).alias("a1"))
        grid = m.crossJoin(kr.select(F.col("row").alias("col"), F.col("mask").alias("g"))).join(x, ["row", "col"], "left")
        miss = lambda a: ((meet(F.col(a), F.col("g")) != 0).cast("int") != F.coalesce("x", F.lit(0))).cast("long")
        errors = hold(grid.groupBy("row").agg(F.sum(miss("a0")).alias("e0"), F.sum(miss("a1")).alias("e1")), d[row])  # else each bit would double the plan
        now = hold(apply_column(now, errors, c, tie), d[row])
    return now.join(errors.withColumnRenamed("row", "idx"), "idx").select("idx", "mask", F.when(bit("mask", rank - 1) == 1, F.col("e1")).otherwise(F.col("e0")).alias("err"))


class Greedy:
    """Decides rows from their histograms; knows how many cells each mask covers.

    Up to DENSE_RANK components that is read off one array of subset sums: a mask covers all cells but those whose common
    mask lies in its complement. Beyond, masks are summed up one by one, and the last ones kept.
    """

    def __init__(self, g: np.ndarray, cells: np.ndarray, rank: int, tie: str):
        self.g, self.cells, self.rank, self.tie = g, cells, rank, tie
        self.covers = None
        if rank <= DENSE_RANK:
            inside, total, full = subset_sums(dense(g, cells, rank)), int(cells.sum()), (1 << rank) - 1
            self.covers = lambda a: total - inside[full & ~a]
            self.cover = lambda a: int(self.covers(a))
        else:
            self.cover = functools.lru_cache(200_000)(lambda a: int(self.cells[(self.g & a) != 0].sum()))
        self.known: dict[tuple, tuple[int, int]] = {}

    def row(self, a: int, g: list[int] | None, n: list[int] | None) -> tuple[int, int]:
        """``decide`` for lists, worked out once for all rows that meet the same masks equally often: of many rows with few ones, most do.

        Ones that meet no component only add to the error.
        """
        g, n = g or [], n or []
        if len(g) > SHORT:
            return self.decide(a, np.array(g, np.int64), np.array(n, np.int64))
        met = sorted(x for x in zip(g, n, strict=True) if x[0])
        key = (a, *met)
        if (got := self.known.get(key)) is None:
            if len(self.known) >= KNOWN:
                self.known.clear()
            got = self.known[key] = self.decide(a, np.array([x[0] for x in met], np.int64), np.array([x[1] for x in met], np.int64))
        return got[0], got[1] + sum(n) - sum(x[1] for x in met)

    def rows(self, masks: pa.Array, gs: pa.Array, ns: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(mask, err) of all rows of a batch, lists of common masks and counts beside them: bit by bit for all rows at once where what masks cover is read off an array, else row by row."""
        if self.covers is None:
            out = [self.row(*x) for x in zip(masks.to_pylist(), gs.to_pylist(), ns.to_pylist(), strict=True)]
            return np.array([x[0] for x in out], np.int64), np.array([x[1] for x in out], np.int64)
        a = masks.to_numpy(zero_copy_only=False).astype(np.int64)
        g, n = (x.flatten().to_numpy(zero_copy_only=False).astype(np.int64) for x in (gs, ns))
        at = np.repeat(np.arange(len(a)), gs.value_lengths().fill_null(0).to_numpy(zero_copy_only=False))

        def total(hit: np.ndarray) -> np.ndarray:
            out = np.zeros(len(a), np.int64)
            np.add.at(out, at[hit], n[hit])
            return out

        for c in range(self.rank):
            b = 1 << c
            low = a & ~b
            cost = self.covers(low | b) - self.covers(low) - 2 * total(((g & b) != 0) & ((g & low[at]) == 0))
            up = (cost < 0) | ((cost == 0) & ((a & b) != 0)) if self.tie == "keep" else cost < 0
            a = np.where(up, low | b, low)
        return a, total(np.ones(len(g), bool)) + self.covers(a) - 2 * total((g & a[at]) != 0)

    def decide(self, a: int, g: np.ndarray, n: np.ndarray) -> tuple[int, int]:
        for c in range(self.rank):
            b = 1 << c
            low = a & ~b
            gain = int(n[((g & b) != 0) & ((g & low) == 0)].sum())
            cost = self.cover(low | b) - self.cover(low) - 2 * gain  # change in differing cells if the bit is set
            a = low | b if cost < 0 or (cost == 0 and self.tie == "keep" and a & b) else low
        return a, int(n.sum()) + self.cover(a) - 2 * int(n[(g & a) != 0].sum())


def common_cells(slow: DataFrame, fast: DataFrame, rank: int, most_masks: int) -> tuple[np.ndarray, np.ndarray] | None:
    """(g, cells) of all index pairs of two factors, from their histograms of masks; None if more than ``most_masks`` would have to pass through the driver."""
    sides = []
    for f in (slow, fast):
        h = mask_hist(f).limit(most_masks + 1).toArrow()  # one more than may be: then they are too many
        if h.num_rows > most_masks:
            return None
        sides.append((h.column("mask").to_numpy().astype(np.int64), h.column("n").to_numpy().astype(np.int64)))
    if rank > DENSE_RANK and len(sides[0][0]) * len(sides[1][0]) > most_masks:
        return None
    return common_masks(*sides, rank)


def update_histogram(t: BinaryTensor, mode: int, masks: DataFrame, slow: DataFrame, fast: DataFrame, rank: int, tie: str = "zero", most_masks: int = 1 << 22) -> DataFrame:
    """(idx, mask, err) in one job: ones joined with two factors, counted by (row, common mask), each row decided by itself.

    Shipped to the tasks is the histogram of common masks, at most 2^rank rows and at most one for each pair of different
    masks; beyond ``most_masks`` of them the bits are decided one by one by column_errors, which ships nothing, and
    whose result is held after each bit.
    """
    if rank > 62:
        raise ValueError("row masks hold up to 62 components")
    hist = row_hist(t, mode, slow, fast)
    cells = common_cells(slow, fast, rank, most_masks)
    if cells is None:
        n, every, now, errors = _dims(t)[role_columns(mode)[0]], global_hist(slow, fast).persist(), masks, None
        hist = hist.persist()
        for c in range(rank):
            errors = hold(column_errors(hist, every, now, c), n)
            now = hold(apply_column(now, errors, c, tie), n)
        hist.unpersist()
        every.unpersist()
        return now.join(errors.withColumnRenamed("row", "idx"), "idx").select("idx", "mask", F.when(bit("mask", rank - 1) == 1, F.col("e1")).otherwise(F.col("e0")).alias("err"))
    greedy = (*cells, rank, tie)
    lists = hist.groupBy("row").agg(F.collect_list(F.struct("g", "cnt")).alias("h")).select(F.col("row").alias("idx"), F.col("h.g").alias("g"), F.col("h.cnt").alias("n"))
    rows = masks.join(lists, "idx", "left").select("idx", "mask", "g", "n")

    def run(batches):
        decide = Greedy(*greedy).rows
        for b in batches:
            yield pa.RecordBatch.from_arrays([b.column(0), *map(pa.array, decide(b.column(1), b.column(2), b.column(3)))], names=["idx", "mask", "err"])

    return rows.mapInArrow(run, "idx long,mask long,err long")


def update_sets(t: BinaryTensor, mode: int, masks: DataFrame, slow: DataFrame, fast: DataFrame, rank: int, tie: str = "zero", most_masks: int = 1 << 20) -> DataFrame:
    """(set_id, idx, mask, err): the histogram update of several sets of factors, each frame with a set_id, in one job over the ones.

    Every index carries the masks of all sets as one list, so the ones are joined and read once; common masks are then
    counted by (set, row, mask) with partial sums. The sets' histograms of masks pass through the driver; more than
    ``most_masks`` of them raise, as separate updates are the way then.
    """
    row, s, f = role_columns(mode)
    d = _dims(t)

    def listed(m: DataFrame, col: str, name: str) -> DataFrame:
        each = m.groupBy(F.col("idx").alias(col)).agg(F.array_sort(F.collect_list(F.struct("set_id", "mask"))).alias(name))
        return F.broadcast(each) if d[col] <= LOCAL_ROWS // 20 else each

    both = t.df.join(listed(slow, s, "ms"), s).join(listed(fast, f, "mf"), f)
    pairs = F.zip_with("ms", "mf", lambda a, b: F.struct(a["set_id"].alias("set_id"), a["mask"].bitwiseAND(b["mask"]).alias("g")))
    each = both.select(F.col(row).alias("idx"), F.explode(pairs).alias("x")).groupBy("x.set_id", "idx", "x.g").agg(F.count("*").alias("n"))
    lists = each.groupBy("set_id", "idx").agg(F.collect_list(F.struct("g", "n")).alias("h")).select("set_id", "idx", F.col("h.g").alias("g"), F.col("h.n").alias("n"))
    cells, sides = {}, []
    for m in (slow, fast):
        h = m.groupBy("set_id", "mask").agg(F.count("*").alias("n")).limit(most_masks + 1).toArrow()
        if h.num_rows > most_masks:
            raise ValueError(f"more than {most_masks} different masks in all sets; update them one by one")
        sides.append([h.column(c).to_numpy().astype(np.int64) for c in ("set_id", "mask", "n")])
    for one in np.unique(sides[0][0]).tolist():
        cells[one] = common_masks(*((m[of == one], n[of == one]) for of, m, n in sides), rank)
    rows = masks.select("set_id", "idx", "mask").join(lists, ["set_id", "idx"], "left").select("set_id", "idx", "mask", "g", "n")

    def run(batches):
        greedy = {}
        for b in batches:
            for of in b.column(0).unique().to_pylist():
                if of not in greedy:
                    greedy[of] = Greedy(*cells[of], rank, tie)
                x = b.filter(pc.equal(b.column(0), of))
                yield pa.RecordBatch.from_arrays([x.column(0), x.column(1), *map(pa.array, greedy[of].rows(x.column(2), x.column(3), x.column(4)))], names=["set_id", "idx", "mask", "err"])

    return rows.mapInArrow(run, "set_id int,idx long,mask long,err long")


def dense_masks(m: DataFrame, n: int) -> np.ndarray:
    """A factor's masks as an array over all ``n`` indices, gathered to the driver (8 bytes an index)."""
    got, out = m.select("idx", "mask").toArrow(), np.zeros(n, np.int64)
    out[got.column("idx").to_numpy()] = got.column("mask").to_numpy()
    return out


@functools.lru_cache(maxsize=4)
def _tables(masks: bytes, rank: int, bits: int) -> RowSums:
    """Tables of a worker process: built once for a factor, not once for a range."""
    return RowSums(np.frombuffer(masks, np.int64), rank, bits)


def update_cached(t: BinaryTensor, mode: int, masks: DataFrame, slow: DataFrame, fast: DataFrame, rank: int, tie: str = "zero", parts: int = 4, bits: int = 15, unfolded: DataFrame | None = None) -> DataFrame:
    """(idx, mask, err) over column ranges with tables of OR-sums.

    Each range cuts its columns into blocks of one copy, looks the sums of all rows' keys up, and adds up differing cells
    for both values of the bit; per bit one job, and two numbers a row and range come back, as the method has it, for rows
    that differ anywhere. The ones are moved once, into a layout that all bits read. The factors pass through the driver:
    modes of more than LOCAL_ROWS indices are refused. unfolded: engine_layout of the mode, persisted by the caller.
    """
    row, s, f = role_columns(mode)
    d = _dims(t)
    n_rows, n_slow, n_fast = d[row], d[s], d[f]
    if max(n_rows, n_slow, n_fast) > LOCAL_ROWS:
        raise ValueError(f"the cached engine gathers factors on the driver; a mode of {max(n_rows, n_slow, n_fast)} is too large, use histogram")
    spark = t.df.sparkSession
    layout = engine_layout(t, mode, parts).persist() if unfolded is None else unfolded
    a, ms, mf = dense_masks(masks, n_rows), dense_masks(slow, n_slow), dense_masks(fast, n_fast).tobytes()
    width, extra = divmod(n_slow * n_fast, parts)
    edges = [p * width + min(p, extra) for p in range(parts + 1)]
    errors = np.zeros((2, n_rows), np.int64)
    for c in range(rank):
        low, high = a & ~(1 << c), a | (1 << c)

        def run(batches, low=low, high=high):
            table, now, e = _tables(mf, rank, bits), None, None
            for b in batches:
                pids, q = b.column(0).to_numpy(), b.column(1).fill_null(-1).to_numpy()
                for at in np.split(np.arange(len(pids)), np.flatnonzero((np.diff(pids) != 0) | (np.diff(q) != 0)) + 1):
                    if not len(at):
                        continue
                    pid, copy = int(pids[at[0]]), int(q[at[0]])
                    if pid != now:  # a range begins, with its row of nulls
                        if e is not None:
                            yield _touched(e)
                        now, e = pid, _covered_cells(table, low, high, ms, n_fast, edges[pid], edges[pid + 1])
                    if copy >= 0:
                        _compare_ones(e, table, low, high, ms[copy], b.column(3).take(at).to_numpy(), b.column(2).take(at).to_numpy())
            if e is not None:
                yield _touched(e)

        total = layout.select("pid", "q", "p", "row").mapInArrow(run, "row long,e0 long,e1 long").groupBy("row").agg(F.sum("e0").alias("e0"), F.sum("e1").alias("e1")).toArrow()
        at = total.column("row").to_numpy()
        errors[:] = 0
        errors[0, at], errors[1, at] = total.column("e0").to_numpy(), total.column("e1").to_numpy()
        up = errors[1] < errors[0]
        a = np.where((errors[1] == errors[0]) & (a == high), high, np.where(up, high, low)) if tie == "keep" else np.where(up, high, low)
    if unfolded is None:
        layout.unpersist()
    err = np.where(a >> (rank - 1) & 1, errors[1], errors[0])
    return spark.createDataFrame(pa.table({"idx": np.arange(n_rows), "mask": a, "err": err}))


def _covered_cells(table: RowSums, low: np.ndarray, high: np.ndarray, ms: np.ndarray, n_fast: int, lo: int, hi: int) -> np.ndarray:
    """Cells of columns ``lo`` below ``hi`` that each row covers, for both values of the bit, block by block."""
    e = np.zeros((2, len(low)), np.int64)
    for q in range(lo // n_fast, -(-hi // n_fast)):
        s_lo, s_hi = max(lo - q * n_fast, 0), min(hi - q * n_fast, n_fast)
        for v, x in enumerate((low, high)):
            keys, inv = np.unique(x & ms[q], return_inverse=True)
            e[v] += table.sums(keys, s_lo, s_hi).sum(axis=1, dtype=np.int64)[inv]
    return e


def _compare_ones(e: np.ndarray, table: RowSums, low: np.ndarray, high: np.ndarray, copy: int, row: np.ndarray, place: np.ndarray) -> None:
    """Add ones of one copy to the differing cells: those that are covered were counted as zeros."""
    first = int(place.min())
    np.add.at(e[0], row, 1)
    np.add.at(e[1], row, 1)
    for v, x in enumerate((low, high)):
        keys, inv = np.unique(x[row] & copy, return_inverse=True)
        sums = table.sums(keys, first, int(place.max()) + 1)
        np.subtract.at(e[v], row, 2 * sums[inv, place - first].astype(np.int64))


def _touched(e: np.ndarray) -> pa.RecordBatch:
    at = np.flatnonzero(e.any(axis=0))
    return pa.RecordBatch.from_arrays([pa.array(at), pa.array(e[0, at]), pa.array(e[1, at])], names=["row", "e0", "e1"])


ENGINES = {"naive": update_naive, "cached": update_cached, "histogram": update_histogram}
