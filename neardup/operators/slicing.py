"""Length slicing: fine intervals, their merging, product grids and machine assignment.

Everything here works on histograms, never on pages: its sizes are bounded by distinct
lengths (which grow with the logarithm of the longest page once intervals are cut) and by
cells, not by the corpus.
"""

from __future__ import annotations

from dataclasses import dataclass, field

from pyspark.sql import Column, DataFrame, functions as F


def fine_bounds(values: list[float], tau: float) -> list[float]:
    """Left bounds of intervals in which any two values have ratio tau at least to the left bound.

    Walking upwards, a value opens an interval when the open one's left bound is less than
    tau times the value.
    """
    if not values:
        raise ValueError("no lengths to slice")
    bounds: list[float] = []
    for v in sorted(set(values)):
        if not bounds or bounds[-1] < tau * v - 1e-9:
            bounds.append(v)
    return bounds


def merge_greedy(counts: list[int], s: int) -> list[list[int]]:
    """Consecutive fine intervals joined into at most ``s`` groups near equal mass; indexes per group."""
    target = sum(counts) / s
    groups: list[list[int]] = []
    held = 0
    for i, c in enumerate(counts):
        if groups and (len(groups) == s or abs(held + c - target) <= abs(held - target)):
            groups[-1].append(i)
            held += c
        else:
            groups.append([i])
            held = c
    return groups


def merge_optimal(counts: list[int], s: int) -> list[list[int]]:
    """Consecutive groups with the least sum of squared distances from equal mass, at most ``s`` of them."""
    k, target = len(counts), sum(counts) / s
    mass = [0]
    for c in counts:
        mass.append(mass[-1] + c)
    cost = [[float("inf")] * (k + 1) for _ in range(s + 1)]
    back = [[0] * (k + 1) for _ in range(s + 1)]
    cost[0][0] = 0.0
    for g in range(1, s + 1):
        for end in range(1, k + 1):
            for start in range(end):
                c = cost[g - 1][start] + (mass[end] - mass[start] - target) ** 2
                if c < cost[g][end]:
                    cost[g][end], back[g][end] = c, start
    # Groups that don't exist are empty machines and cost their full distance.
    g = min(range(1, s + 1), key=lambda g: cost[g][k] + (s - g) * target**2)
    groups, end = [], k
    while g:
        start = back[g][end]
        groups.append(list(range(start, end)))
        end, g = start, g - 1
    return groups[::-1]


#: Products of more cells have no table of machines.
TABLE_CELLS = 1 << 16


@dataclass
class Grid:
    """Left bounds per dimension; the first interval reaches down to 0, the last up without end."""

    bounds: list[list[float]]
    tau: float = 0.8
    machine_of: dict[int, int] = field(default_factory=dict)
    machines: int = 1

    @property
    def n_dims(self) -> int:
        return len(self.bounds)

    @property
    def sizes(self) -> list[int]:
        return [len(b) for b in self.bounds]

    def index(self, value: Column, dim: int) -> Column:
        """Interval of a value, as a binary-search shaped CASE over literals."""
        def branch(lo: int, hi: int) -> Column:
            if hi - lo == 1:
                return F.lit(lo)
            mid = (lo + hi) // 2
            return F.when(value < F.lit(float(self.bounds[dim][mid])), branch(lo, mid)).otherwise(branch(mid, hi))

        return branch(0, len(self.bounds[dim]))

    def place(self, dim: int) -> int:
        out = 1
        for n in self.sizes[:dim]:
            out *= n
        return out

    def home(self, vec: Column) -> Column:
        """Cell number of a length vector: mixed radix over interval indexes."""
        out = F.lit(0).cast("long")
        for i in range(self.n_dims):
            out = out + self.index(vec[i], i).cast("long") * self.place(i)
        return out

    def indexes(self, cell: int) -> tuple[int, ...]:
        out = []
        for n in self.sizes:
            out.append(cell % n)
            cell //= n
        return tuple(out)

    @property
    def cells(self) -> int:
        return self.place(self.n_dims)

    def machine_table(self) -> list[int]:
        """Machine of every cell of the product, bounded by ``TABLE_CELLS``.

        A cell that was empty when machines were dealt goes where the cell before it in Z-order
        went, so that neighbours stay together. Without machines, cells are dealt in Z-order.
        """
        if self.cells > TABLE_CELLS:
            raise ValueError(f"{self.cells} cells are too many for a table of machines")
        order = sorted(range(self.cells), key=lambda c: (z_order(self.indexes(c)), c))
        out, last = [0] * self.cells, 0
        for k, c in enumerate(order):
            last = self.machine_of.get(c, last) if self.machine_of else k * self.machines // self.cells
            out[c] = last
        return out

    def machine_runs(self) -> list[tuple[int, int]]:
        """(first Z-order number, machine) of the runs of ``machine_table``, for any number of cells."""
        if self.machine_of:
            starts = [(z_order(self.indexes(c)), m) for c, m in self.machine_of.items()]
        elif self.machines > 1:
            order = sorted(z_order(self.indexes(c)) for c in range(self.cells))
            starts = [(order[-(-m * self.cells // self.machines)], m) for m in range(self.machines) if -(-m * self.cells // self.machines) < self.cells]
        else:
            starts = []
        runs = [(0, 0)]
        for z, m in sorted(starts):
            if m != runs[-1][1]:
                runs.append((z, m))
        return runs

    def locate(self, vec: list[float]) -> int:
        """Cell number on the driver, for tests and reports."""
        cell = 0
        for i, v in enumerate(vec):
            cell += max(0, sum(b <= v for b in self.bounds[i]) - 1) * self.place(i)
        return cell


def histograms(vectors: DataFrame, n_dims: int) -> list[list[tuple[int, int]]]:
    """Per dimension the sorted (length, pages): one aggregate.

    The result has a row for each distinct sub-length, so it is bounded by the longest page
    (words), not by the corpus.
    """
    rows = vectors.select(F.posexplode("len_vec").alias("dim", "v")).groupBy("dim", "v").agg(F.count("*").alias("n")).collect()
    out: list[list[tuple[int, int]]] = [[] for _ in range(n_dims)]
    for r in sorted(rows, key=lambda r: r["v"]):
        out[r["dim"]].append((r["v"], r["n"]))
    return out


def _near_equal_factors(s: int, n: int) -> list[int]:
    """n factors whose product is s, as equal as s allows."""
    if n == 1:
        return [s]
    best = min((f for f in range(1, s + 1) if s % f == 0), key=lambda f: abs(f - s ** (1 / n)))
    return [best, *_near_equal_factors(s // best, n - 1)]


def build_grid(vectors: DataFrame, n_dims: int, tau: float = 0.8, merge: str = "none", targets: int | None = None, sample: float | None = None, seed: int = 7) -> Grid:
    """Grid over length vectors (column len_vec), each dimension sliced on its own.

    merge none keeps fine intervals; greedy or optimal join them so that the product has
    about ``targets`` cells. ``sample`` builds from a share of the pages.
    """
    return grid_of(histograms(vectors.sample(sample, seed) if sample else vectors, n_dims), tau, merge, targets)


def grid_of(hist: list[list[tuple[int, int]]], tau: float = 0.8, merge: str = "none", targets: int | None = None) -> Grid:
    """The same from histograms at hand."""
    n_dims = len(hist)
    factors = _near_equal_factors(targets, n_dims) if targets else [0] * n_dims
    bounds = []
    for h, want in zip(hist, factors, strict=True):
        fine = fine_bounds([v for v, _ in h], tau)
        if merge != "none":
            counts = [0] * len(fine)
            at = 0
            for v, n in h:
                while at + 1 < len(fine) and fine[at + 1] <= v:
                    at += 1
                counts[at] += n
            groups = (merge_greedy if merge == "greedy" else merge_optimal)(counts, want)
            fine = [fine[g[0]] for g in groups]
        bounds.append([float(b) for b in fine])
    return Grid(bounds, tau)


def cell_counts(vectors: DataFrame, grid: Grid) -> list[tuple[int, int]]:
    """Occupied cells and their pages."""
    return sorted((r["cell_id"], r["n"]) for r in vectors.groupBy(grid.home(F.col("len_vec")).alias("cell_id")).agg(F.count("*").alias("n")).collect())


def coarser_counts(cells: list[tuple[int, int]], fine: Grid, coarse: Grid) -> list[tuple[int, int]]:
    """Pages per cell of a grid whose bounds are among the fine grid's, from the fine cells alone."""
    out: dict[int, int] = {}
    for c, n in cells:
        at = coarse.locate([fine.bounds[d][i] for d, i in enumerate(fine.indexes(c))])
        out[at] = out.get(at, 0) + n
    return sorted(out.items())


def z_order(index: tuple[int, ...]) -> int:
    """Interleaved bits of interval indexes: neighbours in the grid are near in this order."""
    out = 0
    for bit in range(max(i.bit_length() for i in index) if any(index) else 1):
        for d, i in enumerate(index):
            out |= (i >> bit & 1) << (bit * len(index) + d)
    return out


def assign_machines(grid: Grid, cells: list[tuple[int, int]], s: int, method: str = "zorder") -> Grid:
    """The grid with occupied cells dealt to ``s`` machines.

    zorder: contiguous in Z-order at equal mass; lpt: largest cell to the least loaded
    machine; round_robin: by rank; one_to_one: cell number mod s.
    """
    out: dict[int, int] = {}
    total = sum(n for _, n in cells) or 1
    if method == "zorder":
        before = 0
        for c, n in sorted(cells, key=lambda x: (z_order(grid.indexes(x[0])), x[0])):
            out[c] = min(s - 1, int((before + n / 2) * s / total))
            before += n
    elif method == "lpt":
        loads = [0] * s
        for c, n in sorted(cells, key=lambda x: (-x[1], x[0])):
            m = loads.index(min(loads))
            out[c] = m
            loads[m] += n
    elif method == "round_robin":
        out = {c: k % s for k, (c, _) in enumerate(sorted(cells))}
    elif method == "one_to_one":
        out = {c: c % s for c, _ in cells}
    else:
        raise ValueError(f"unknown assignment {method}")
    return Grid(grid.bounds, grid.tau, out, s)
