"""Baselines: association-based start with greedy cover, and random-walk dense blocks with and without merging."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions.bits import hash32
from .tensor import MODES, BinaryTensor, unfold

# ---- association start ------------------------------------------------------


def association(u: DataFrame, tau: float = 0.7, max_columns: int | None = None) -> DataFrame:
    """(p, q, conf): of the rows with a one in column p, the share with one in column q, where it reaches ``tau``.

    Quadratic in the columns by nature: with ``max_columns``, MemoryError is raised beyond so many, as the published runs ended.
    """
    if max_columns is not None and u.select("col").distinct().count() > max_columns:
        raise MemoryError(f"association over more than {max_columns} columns")
    n = u.groupBy(F.col("col").alias("p")).agg(F.count("*").alias("n"))
    pairs = u.select("row", F.col("col").alias("p")).join(u.select("row", F.col("col").alias("q")), "row").groupBy("p", "q").agg(F.count("*").alias("both"))
    return pairs.join(n, "p").withColumn("conf", F.round(F.col("both") / F.col("n"), 6)).filter(F.col("conf") >= tau).select("p", "q", "conf")


def column_classes(u: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(ones of one column a class, (q, weight) of each class): a class is all columns with ones in the same rows, named by the smallest.

    Sets of rows are told apart by their size and 128 bits of hashes. Equal columns have equal associations, so a class
    counts as its number of columns, and nothing is quadratic in these.
    """
    sets = u.groupBy("col").agg(F.count("*").alias("n"), *(F.bit_xor(F.xxhash64(F.lit(s), F.col("row"))).alias(f"h{s}") for s in (1, 2)))
    classes = sets.groupBy("n", "h1", "h2").agg(F.min("col").alias("q"), F.count("*").alias("weight")).select("q", "weight")
    return u.join(classes.select(F.col("q").alias("col")), "col", "left_semi").select("row", "col"), classes


def cover_scores(u: DataFrame, candidates: DataFrame, covered: DataFrame | None = None, plus: float = 1.0, minus: float = 1.0) -> DataFrame:
    """(candidate, row, gain) of the rows that would gain by a candidate pattern (p, q): ``plus`` for each new one, minus ``minus`` for each new zero; cells already covered count for neither. Where candidates have a ``weight``, column q counts as so many."""
    weight = (F.col("weight") if "weight" in candidates.columns else F.lit(1).cast("long")).alias("weight")
    patterns = candidates.select(F.col("p").alias("candidate"), F.col("q").alias("col"), weight)
    size = patterns.groupBy("candidate").agg(F.sum("weight").alias("size"))
    hits = u.join(patterns, "col")
    cells = hits.groupBy("candidate", "row").agg(F.sum("weight").alias("ones"))
    if covered is not None:
        c = covered.join(patterns, "col")
        c = c.join(u.withColumn("x", F.lit(1)), ["row", "col"], "left")
        c = c.groupBy("candidate", "row").agg(F.sum("weight").alias("seen"), F.coalesce(F.sum(F.when(F.col("x").isNotNull(), F.col("weight"))), F.lit(0)).alias("seen_ones"))
        cells = cells.join(c, ["candidate", "row"], "left")
        new, zeros = F.col("ones") - F.coalesce("seen_ones", F.lit(0)), F.col("size") - F.col("ones") - F.coalesce("seen", F.lit(0)) + F.coalesce("seen_ones", F.lit(0))
    else:
        new, zeros = F.col("ones"), F.col("size") - F.col("ones")
    return cells.join(size, "candidate").select("candidate", "row", (plus * new - minus * zeros).alias("gain")).filter("gain > 0")


def cover_round(u: DataFrame, candidates: DataFrame, covered: DataFrame | None = None, plus: float = 1.0, minus: float = 1.0) -> DataFrame:
    """One row (candidate, score): the pattern with the largest sum of gains; ties go to the smaller number."""
    s = cover_scores(u, candidates, covered, plus, minus).groupBy("candidate").agg(F.sum("gain").alias("score"))
    return s.orderBy(F.desc("score"), "candidate").limit(1)


def association_factor(u: DataFrame, rows: int, rank: int, tau: float = 0.7) -> DataFrame:
    """(idx, mask): ``rank`` rounds of greedy cover; bit r of a row says that it uses the pattern of round r.

    Patterns are those of column_classes: they cover and leave out equal columns together.
    """
    spark = u.sparkSession
    u, classes = column_classes(u)
    u = u.persist()
    cand, covered, uses = association(u, tau).join(classes, "q").persist(), None, []
    for r in range(rank):
        top = cover_round(u, cand, covered).first()
        if top is None:
            break
        using = cover_scores(u, cand.filter(F.col("p") == top["candidate"]), covered).select("row")
        used = [x.row for x in using.collect()]  # rows of one factor
        uses += [(i, r) for i in used]
        pattern = cand.filter(F.col("p") == top["candidate"]).select(F.col("q").alias("col"))
        cells = spark.createDataFrame([(i,) for i in used], "row long").crossJoin(pattern)
        covered = cells if covered is None else spark.createDataFrame(covered.unionByName(cells).distinct().toArrow())
    cand.unpersist()
    u.unpersist()
    own = spark.createDataFrame(uses, "idx long, r int").groupBy("idx").agg(F.bit_or(F.expr("shiftleft(1L, r)")).alias("mask"))
    return spark.range(rows).select(F.col("id").alias("idx")).join(own, "idx", "left").select("idx", F.coalesce("mask", F.lit(0)).cast("long").alias("mask"))


def init_association(t: BinaryTensor, rank: int, tau: float = 0.7) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Starts of the three factors from the associations of the three unfoldings."""
    return tuple(association_factor(unfold(t, m), n, rank, tau) for m, n in enumerate(t.dims, 1))


def assoc_als(t: BinaryTensor, rank: int, max_iter: int = 10, tau: float = 0.7, engine: str = "naive"):
    """The alternating baseline: association start, then plain sweeps in a single partition."""
    from ..plans.factorize import factorize

    one = BinaryTensor(t.df.coalesce(1), t.dims)
    return factorize(one, rank, max_iter, init=[init_association(one, rank, tau)], engine=engine)


# ---- random walks -----------------------------------------------------------


def walk_index(t: BinaryTensor) -> DataFrame:
    """(mode, f1, f2, nth, size, i, j, k): every one, once in each of its three fibres, with its place among the fibre's ones."""
    from pyspark.sql import Window as W

    out = []
    for n, m in enumerate(MODES):
        a, b = (x for x in MODES if x != m)
        w = W.partitionBy(a, b)
        out.append(t.df.select(F.lit(n).alias("mode"), F.col(a).alias("f1"), F.col(b).alias("f2"), (F.row_number().over(w.orderBy(m)) - 1).alias("nth"), F.count("*").over(w).alias("size"), *MODES))
    return reduce(DataFrame.unionByName, out)


def walk_step(at: DataFrame, index: DataFrame, step: int, seed: int) -> DataFrame:
    """One step of all walks (walk_id, i, j, k) at once: along a hashed mode, to a hashed place of that fibre; one join each on fibre sizes and places."""
    mode = F.pmod(hash32(seed, "mode", step, F.col("walk_id")), F.lit(3).cast("long")).cast("int")
    f1 = F.when(F.col("mode") == 0, F.col("j")).otherwise(F.col("i"))
    f2 = F.when(F.col("mode") == 2, F.col("j")).otherwise(F.col("k"))
    now = at.withColumn("mode", mode).select("walk_id", "mode", f1.alias("f1"), f2.alias("f2"))
    sizes = index.filter("nth = 0").select("mode", "f1", "f2", "size")
    aim = now.join(sizes, ["mode", "f1", "f2"]).withColumn("nth", F.pmod(hash32(seed, "nth", step, F.col("walk_id")), F.col("size")).cast("int")).drop("size")
    return aim.join(index.drop("size"), ["mode", "f1", "f2", "nth"]).select("walk_id", F.lit(step).alias("step"), *MODES)


def block_density(blocks: DataFrame, t: BinaryTensor) -> DataFrame:
    """(block_id, ones, volume, density): ones of the tensor inside each block (i_set, j_set, k_set), by joining memberships."""
    volume = (F.size("i_set").cast("long") * F.size("j_set") * F.size("k_set")).alias("volume")
    ones = t.df
    for m in MODES:
        own = blocks.select("block_id", F.explode(f"{m}_set").alias(m))
        ones = ones.join(own, [m] if m == "i" else ["block_id", m])
    n = ones.groupBy("block_id").agg(F.count("*").alias("ones"))
    return blocks.select("block_id", volume).join(n, "block_id", "left").select("block_id", F.coalesce("ones", F.lit(0)).alias("ones"), "volume", F.round(F.coalesce("ones", F.lit(0)) / F.col("volume"), 6).alias("density"))


def walk_blocks(t: BinaryTensor, rank: int, walk_len: int = 5, min_block=(4, 4, 4), min_density: float = 0.85, n_walks: int = 60, restarts: int = 8, min_visits: int = 2, seed: int = 1) -> DataFrame:
    """(block_id, i_set, j_set, k_set, ones, volume, density): dense blocks around starts that many short walks revisit.

    ``n_walks`` starts by hash, ``restarts`` walks from each. Indices that at least ``min_visits`` visits of a start's walks
    touched make a candidate; it is grown by the indices whose slice of it is dense enough, and kept if every side and the
    density reach their bounds. The ``rank`` blocks with most ones stay.
    """
    spark = t.df.sparkSession
    index = walk_index(t).persist()
    try:
        starts = t.df.orderBy(hash32(seed, "start", *(F.col(m) for m in MODES)), *MODES).limit(n_walks).collect()  # n_walks rows
        at = spark.createDataFrame([(s * restarts + r, x.i, x.j, x.k) for s, x in enumerate(starts) for r in range(restarts)], "walk_id long, i long, j long, k long")
        seen = at.select("walk_id", *MODES)
        for step in range(walk_len):
            at = spark.createDataFrame(walk_step(at, index, step, seed).select("walk_id", *MODES).toArrow())
            seen = seen.unionByName(at)
        seen = seen.withColumn("block_id", F.expr(f"walk_id div {restarts}L"))
        sides = None
        for m in MODES:
            own = seen.groupBy("block_id", m).agg(F.count("*").alias("n")).filter(F.col("n") >= min_visits).groupBy("block_id").agg(F.sort_array(F.collect_set(m)).alias(f"{m}_set"))
            sides = own if sides is None else sides.join(own, "block_id")
        for m in MODES:
            sides = spark.createDataFrame(_grown(sides, t, m, min_density).toArrow())
        big = reduce(lambda a, b: a & b, (F.size(f"{m}_set") >= n for m, n in zip(MODES, min_block, strict=True)))
        sides = sides.filter(big).dropDuplicates([f"{m}_set" for m in MODES])
        out = sides.join(block_density(sides, t), "block_id").filter(F.col("density") >= min_density)
        return spark.createDataFrame(out.orderBy(F.desc("ones"), "block_id").limit(rank).toArrow())
    finally:  # also where the run is stopped
        index.unpersist()


def _grown(blocks: DataFrame, t: BinaryTensor, mode: str, share: float) -> DataFrame:
    """Blocks whose side of ``mode`` becomes all indices with at least ``share`` of the two other sides' cells as ones."""
    others = [m for m in MODES if m != mode]
    area = F.size(f"{others[0]}_set") * F.size(f"{others[1]}_set")
    ones = t.df
    for n, m in enumerate(others):
        ones = ones.join(blocks.select("block_id", F.explode(f"{m}_set").alias(m)), [m] if n == 0 else ["block_id", m])
    n = ones.groupBy("block_id", mode).agg(F.count("*").alias("n")).join(blocks.select("block_id", area.alias("area")), "block_id")
    side = n.filter(F.col("n") >= share * F.col("area")).groupBy("block_id").agg(F.sort_array(F.collect_set(mode)).alias("new"))
    return blocks.join(side, "block_id").select("block_id", *(F.col("new").alias(f"{m}_set") if m == mode else F.col(f"{m}_set") for m in MODES))


def merge_round(blocks: DataFrame, t: BinaryTensor, threshold: float) -> DataFrame:
    """(left_id, right_id, density, merged) of the pairs of blocks that overlap in every mode: the density of their union, and whether it reaches ``threshold``."""
    r = blocks.select(F.col("block_id").alias("right_id"), *(F.col(f"{m}_set").alias(f"{m}2") for m in MODES))
    l_ = blocks.select(F.col("block_id").alias("left_id"), *(f"{m}_set" for m in MODES))
    near = reduce(lambda a, b: a & b, (F.arrays_overlap(f"{m}_set", f"{m}2") for m in MODES))
    pairs = l_.join(r, (F.col("left_id") < F.col("right_id")) & near)
    both = pairs.select("left_id", "right_id", *(F.array_union(f"{m}_set", f"{m}2").alias(f"{m}_set") for m in MODES)).withColumn("block_id", F.struct("left_id", "right_id"))
    d = block_density(both.select("block_id", *(f"{m}_set" for m in MODES)), t)
    return d.select("block_id.left_id", "block_id.right_id", "density", (F.col("density") >= threshold).alias("merged"))


def walk_merge(blocks: DataFrame, t: BinaryTensor, destructive: float, rounds: int = 20) -> DataFrame:
    """Blocks merged pair by pair, densest first, while a union's density is at least 1 - (destructive + 0.05)."""
    spark, threshold = blocks.sparkSession, 1 - (destructive + 0.05)
    now = blocks.select("block_id", *(f"{m}_set" for m in MODES))
    for _ in range(rounds):
        best = merge_round(now, t, threshold).filter("merged").orderBy(F.desc("density"), "left_id", "right_id").collect()  # pairs of at most rank blocks
        used: set[int] = set()
        chosen = [p for p in best if not {p.left_id, p.right_id} & used and not used.update((p.left_id, p.right_id))]
        if not chosen:
            break
        to = spark.createDataFrame([(p.right_id, p.left_id) for p in chosen], "block_id long, into long")
        grouped = now.join(to, "block_id", "left").withColumn("block_id", F.coalesce("into", "block_id")).groupBy("block_id")
        now = spark.createDataFrame(grouped.agg(*(F.sort_array(F.array_distinct(F.flatten(F.collect_list(f"{m}_set")))).alias(f"{m}_set") for m in MODES)).toArrow())
    return now.join(block_density(now, t), "block_id")


def blocks_to_factors(blocks: DataFrame, rank: int, dims) -> tuple[DataFrame, DataFrame, DataFrame]:
    """Factors whose components are the ``rank`` blocks with most ones."""
    spark = blocks.sparkSession
    top = spark.createDataFrame([(r, *(list(x[f"{m}_set"]) for m in MODES)) for r, x in enumerate(blocks.orderBy(F.desc("ones"), "block_id").limit(rank).collect())], "r int, i_set array<long>, j_set array<long>, k_set array<long>")
    out = []
    for m, n in zip(MODES, dims, strict=True):
        own = top.select("r", F.explode(f"{m}_set").alias("idx")).groupBy("idx").agg(F.bit_or(F.expr("shiftleft(1L, r)")).alias("mask"))
        out.append(spark.range(n).select(F.col("id").alias("idx")).join(own, "idx", "left").select("idx", F.coalesce("mask", F.lit(0)).cast("long").alias("mask")))
    return tuple(out)
