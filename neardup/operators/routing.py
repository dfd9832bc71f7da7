"""Similarity bounding boxes and the cells and machines a page is sent to."""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, functions as F

from neardup.functions.similarity import TOLERANCE

from .features import delta, epsilon
from .slicing import TABLE_CELLS, Grid


def rho_from(eps: float, dlt: float, one_sided: bool = False) -> float:
    """Enlarging factor from the slack quantiles; one-sided: shingle sets never exceed lengths."""
    if not 0 <= eps < 1 or not 0 <= dlt < 1:
        raise ValueError("slack of 1 or more has no finite factor: use a lower quantile or a fixed factor")
    out = (1 + dlt) / (1 - dlt)
    return out / (1 - eps) if one_sided else out * (1 + eps) / (1 - eps)


def estimate_rho(sig: DataFrame, n_dims: int, quantile: float = 0.9, sample: float | None = None, one_sided: bool = False, seed: int = 7) -> float:
    """Factor from the quantiles of both slacks over (a sample of) signatures."""
    part = sig.sample(sample, seed) if sample else sig
    gap = F.lit(0.0) if n_dims == 1 else delta("len", "len_vec", n_dims)
    q = part.select(epsilon("n_shingles", "len").alias("e"), gap.alias("d")).agg(F.percentile_approx("e", quantile).alias("e"), F.percentile_approx("d", quantile).alias("d")).first()
    return rho_from(q["e"] or 0.0, q["d"] or 0.0, one_sided)


def _check(tau: float, rho: float) -> None:
    if not 0 < tau <= 1 or rho < 1:
        raise ValueError("tau must be in (0, 1] and rho at least 1")


def bounding_box(vec: Column | str, tau: float, rho: float = 1.0) -> tuple[Column, Column]:
    """Closed box: lower and upper corner of the lengths a page similar at tau can have."""
    _check(tau, rho)
    v = F.col(vec) if isinstance(vec, str) else vec
    return F.transform(v, lambda x: x * F.lit(tau) / F.lit(rho)), F.transform(v, lambda x: x * F.lit(rho) / F.lit(tau))


def outside_box(a: list[float], b: list[float], tau: float, rho: float) -> bool:
    """Driver form of the non-candidate condition: some dimension's ratio is below tau / rho."""
    return any(min(x, y) < tau / rho * max(x, y) - TOLERANCE for x, y in zip(a, b, strict=True))


def inside_box(a: Column, b: Column, n_dims: int, tau: float, rho: float) -> Column:
    """Both vectors in each other's closed box; symmetric."""
    tests = [F.least(a[i], b[i]) * rho >= tau * F.greatest(a[i], b[i]) - TOLERANCE for i in range(n_dims)]
    return reduce(lambda x, y: x & y, tests)


def home_cell(df: DataFrame, grid: Grid) -> DataFrame:
    return df.withColumn("cell_id", grid.home(F.col("len_vec")))


def box_ranges(vec: Column, grid: Grid, tau: float, rho: float) -> list[tuple[Column, Column]]:
    """Per dimension the first and last interval that the box of ``vec`` meets."""
    _check(tau, rho)
    return [(grid.index(vec[i] * F.lit(tau) / F.lit(rho), i), grid.index(vec[i] * F.lit(rho) / F.lit(tau), i)) for i in range(grid.n_dims)]


def route(df: DataFrame, grid: Grid, tau: float, rho: float = 1.0, occupied: list[int] | None = None) -> DataFrame:
    """One row for each page and cell its box meets: adds cell_id, is_home. Only rows widen, nothing moves.

    ``occupied`` (bounded by the grid) drops cells without residents.
    """
    vec = F.col("len_vec")
    out = df
    for i, (lo, hi) in enumerate(box_ranges(vec, grid, tau, rho)):
        out = out.withColumn(f"__i{i}", F.explode(F.sequence(lo, hi)))
    cell = reduce(lambda x, y: x + y, (F.col(f"__i{i}").cast("long") * grid.place(i) for i in range(grid.n_dims)))
    out = out.withColumn("cell_id", cell).withColumn("is_home", F.col("cell_id") == grid.home(vec)).drop(*(f"__i{i}" for i in range(grid.n_dims)))
    if occupied is not None:
        cells = df.sparkSession.createDataFrame([(c,) for c in occupied], "cell_id long")
        out = out.join(F.broadcast(cells), "cell_id", "left_semi")
    return out


def machine_at(grid: Grid, cell: Column) -> Column:
    """Machine of a cell number, looked up in what the grid says of all cells, which the plan holds as literals."""
    return F.element_at(machines_at(grid, F.array(cell)), 1)


def machines_at(grid: Grid, cells: Column) -> Column:
    """Machines of an array of cell numbers: by the grid's table, or where that would be too long by its runs in Z-order."""
    if grid.cells <= TABLE_CELLS:
        table = F.split(F.lit(",".join(map(str, grid.machine_table()))), ",").cast("array<int>")
        return F.transform(cells, lambda c: F.element_at(table, (c + 1).cast("int")))
    runs = grid.machine_runs()
    if len(runs) == 1:
        return F.transform(cells, lambda c: F.lit(runs[0][1]))

    def machine(z: Column, lo: int, hi: int) -> Column:
        if hi - lo == 1:
            return F.lit(runs[lo][1])
        mid = (lo + hi) // 2
        return F.when(z < F.lit(runs[mid][0]), machine(z, lo, mid)).otherwise(machine(z, mid, hi))

    return F.transform(F.transform(cells, lambda c: _z_order(grid, c)), lambda z: machine(z, 0, len(runs)))


def _z_order(grid: Grid, cell: Column) -> Column:
    """``slicing.z_order`` of a cell's interval indexes."""
    out = F.lit(0).cast("long")
    for d, n in enumerate(grid.sizes):
        at = F.pmod(F.floor(cell / F.lit(grid.place(d))), F.lit(n))
        for bit in range((n - 1).bit_length()):
            out = out.bitwiseOR(F.shiftleft(F.shiftright(at, bit).bitwiseAND(F.lit(1)).cast("long"), bit * grid.n_dims + d))
    return out


def cells_between(ends: list[tuple[Column, Column]], grid: Grid) -> Column:
    """Array of the numbers of all cells between first and last intervals per dimension. No row widens, nothing moves."""
    cells = F.array(F.lit(0).cast("long"))
    for i, (lo, hi) in enumerate(ends):
        cells = _sums(cells, _scaled(F.sequence(lo, hi), grid.place(i)))
    return cells


def _scaled(indexes: Column, place: int) -> Column:
    return F.transform(indexes, lambda k: k.cast("long") * place)


def _sums(a: Column, b: Column) -> Column:
    """Every element of one array plus every element of the other."""
    return F.flatten(F.transform(a, lambda x: F.transform(b, lambda y: x + y)))


def with_machine(routes: DataFrame, grid: Grid) -> DataFrame:
    """Adds the machine of each cell; cells without a machine (empty in training) hash to one."""
    known = routes.sparkSession.createDataFrame(list(grid.machine_of.items()), "cell_id long, machine int")
    return routes.join(F.broadcast(known), "cell_id", "left").withColumn("machine", F.coalesce("machine", F.pmod("cell_id", F.lit(grid.machines)).cast("int")))


def route_all(df: DataFrame, machines: int) -> DataFrame:
    """Baseline: every page to every machine. For measures only."""
    return df.withColumn("machine", F.explode(F.sequence(F.lit(0), F.lit(machines - 1))))


def route_lsh(df: DataFrame, bands: int, machines: int, num_hashes: int = 16) -> DataFrame:
    """Baseline: a page goes to the machine of each of its fingerprint bands."""
    from neardup.functions.similarity import minhash

    rows = num_hashes // bands
    sketch = minhash("shingles", num_hashes)
    keys = [F.xxhash64(F.lit(b), *(sketch[b * rows + r] for r in range(rows))) for b in range(bands)]
    return df.where("n_shingles > 0").withColumn("bucket", F.explode(F.array(*keys))).withColumn("machine", F.pmod("bucket", F.lit(machines)).cast("int"))


def lsh_match_counts(routed: DataFrame) -> DataFrame:
    """Baseline's second step: matches of each pair summed over machines."""
    a = routed.select(F.col("page_id").alias("lo_id"), "bucket")
    b = routed.select(F.col("page_id").alias("hi_id"), "bucket")
    return a.join(b, "bucket").where("lo_id < hi_id").groupBy("lo_id", "hi_id").agg(F.count("*").alias("matches"))


def migration(df: DataFrame, old: Grid, new: Grid) -> DataFrame:
    """Share of pages whose machine differs under two grids."""
    a = with_machine(home_cell(df, old), old).select("page_id", F.col("machine").alias("m_old"))
    b = with_machine(home_cell(df, new), new).select("page_id", F.col("machine").alias("m_new"))
    return a.join(b, "page_id").agg(F.avg((F.col("m_old") != F.col("m_new")).cast("double")).alias("migrated"))
