"""Distributions of lines by convolution on an integer lattice.

(S0, S1) = (sum of M, sum of tick x M) of a cell is a sum over independent objects, so its distribution is a
product in a commutative monoid: objects of a tick first (one dimension), by (cell, salt), then the ticks of
a cell; a coarser cell is the product of finer ones. Lines come from the sums at the end, exactly. Kernels:
`direct` shifts one array over the box of all sums, or multiplies sparse maps where these are less work; `fft`
multiplies dense arrays in the frequency domain, with the support from a second transform of counts, so that
neither noise enters nor small masses leave. Boxes are those of S1 less the lean of the points along S0. `per_step` is the sequential
variant that rounds slope and intercept to integers after each object; its error is measured and not hidden.

Support grows with objects, ticks and measures. Where points are handed over by slabs, a box above `max_support` is
multiplied by transforms of two halves of its ticks and made by slabs of its rows (`in_slabs`); where a cell is one
row of arrays, kernels refuse more than `max_support` points instead of dropping any; `slope_bracket` is what such
cells take: slopes on a fixed grid, once rounded down and once up, enclose the probability; with `split` each contribution is spread over two grid points, which keeps
the mean but certifies nothing.
"""

from __future__ import annotations

import math

import numpy as np
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .runs import by_runs, pieces, with_cells

MAX_SUPPORT = 4_000_000
MAX_BOX = 1 << 28  # points of the largest box that is made by slabs; its spectrum and those of two halves are held
SLAB = 1 << 20  # points of a slab
CHUNK = 1 << 15  # points of a row of arrays that is made flat next
LATTICE = "t_lo long, t_hi long, s0 array<long>, s1 array<long>, p array<double>"


def _refused(max_support: int) -> ValueError:
    return ValueError(f"support above {max_support}: use a coarser step, the slope alone or slope_bracket")


def merged(keys: np.ndarray, mass: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Equal keys once, in order, with the sum of their masses."""
    low = int(keys.min())
    span = int(keys.max()) - low + 1
    if span <= 16 * len(keys) + 1024:  # as an array over the whole range
        at = keys - low
        held = np.flatnonzero(np.bincount(at, minlength=span))
        return held + low, np.bincount(at, weights=mass, minlength=span)[held]
    found, inverse = np.unique(keys, return_inverse=True)
    return found, np.bincount(inverse.ravel(), weights=mass, minlength=len(found))


def transformed(a: tuple, b: tuple) -> tuple[np.ndarray, np.ndarray]:
    """The sum of two independent integers by transforms over their range; the support comes from transformed counts."""
    (x, p), (y, q) = a, b
    lo_x, lo_y = int(x.min()), int(y.min())
    n = int(x.max()) - lo_x + int(y.max()) - lo_y + 1
    size = 1 << (n - 1).bit_length()
    size = 3 * size // 4 if 3 * size // 4 >= n else size

    spectrum = lambda at, weight: np.fft.rfft(np.bincount(at, weights=weight, minlength=size))
    count = np.fft.irfft(spectrum(x - lo_x, np.ones(len(x))) * spectrum(y - lo_y, np.ones(len(y))), size)[:n]
    held = np.flatnonzero(count > 0.5)
    mass = np.fft.irfft(spectrum(x - lo_x, p) * spectrum(y - lo_y, q), size)
    return held + lo_x + lo_y, np.maximum(mass[held], 0.0)


def added(a: tuple, b: tuple, max_support: int = MAX_SUPPORT) -> tuple[np.ndarray, np.ndarray]:
    """Values and masses of the sum of two independent integers: all pairs, or transforms where these are less work."""
    (x, p), (y, q) = a, b
    pairs = len(p) * len(q)
    span = int(x.max()) - int(x.min()) + int(y.max()) - int(y.min()) + 1
    if pairs > max(1 << 14, 8 * span) or 4 * max_support < pairs and span <= 16 * max_support:
        got = transformed(a, b)
    elif pairs > 4 * max_support:
        raise _refused(max_support)
    else:
        got = merged((x[:, None] + y[None, :]).ravel(), np.outer(p, q).ravel())
    if len(got[0]) > max_support:
        raise _refused(max_support)
    return got


def leaning(*sets: np.ndarray) -> int:
    """How many units the second coordinate gains with one of the first, from the ends of each set: taken out, the points lie in a box that doesn't grow with the ticks' distance from 0."""
    run = rise = 0
    for x in sets:
        a, b = x[x[:, 0].argmin()], x[x[:, 0].argmax()]
        run, rise = run + int(b[0] - a[0]), rise + int(b[1] - a[1])
    return round(rise / run) if run else 0


def upright(z: np.ndarray, lean: int) -> np.ndarray:
    return np.stack([z[:, 0], z[:, 1] - lean * z[:, 0]], axis=1)


def product(a: tuple, b: tuple, max_support: int = MAX_SUPPORT) -> tuple[np.ndarray, np.ndarray]:
    """Points (n, 2) and masses of the sum of two independent lattice vectors: one dimension, where the second coordinate is packed below the first."""
    (x, p), (y, q) = a, b
    lean = leaning(x, y)
    x, y = upright(x, lean), upright(y, lean)
    lo_x, lo_y = x.min(axis=0), y.min(axis=0)
    width = int(x[:, 1].max() - lo_x[1] + y[:, 1].max() - lo_y[1]) + 1
    pack = lambda z, lo: (z[:, 0] - lo[0]) * width + z[:, 1] - lo[1]
    key, mass = added((pack(x, lo_x), p), (pack(y, lo_y), q), max_support)
    return upright(np.stack([key // width, key % width], axis=1) + lo_x + lo_y, -lean), mass


def _length(n: int) -> int:
    """A length from n on that transforms well."""
    size = 1 << max(3, (n - 1).bit_length())
    return next(k for k in (5 * size // 8, 3 * size // 4, size) if k >= n)


def fft_product(a: tuple, b: tuple, max_support: int = MAX_SUPPORT) -> tuple[np.ndarray, np.ndarray]:
    """The same by two-dimensional transforms on the bounding boxes; the support comes from transformed counts, which round to integers."""
    (x, p), (y, q) = a, b
    lean = leaning(x, y)
    x, y = upright(x, lean), upright(y, lean)
    lo_x, lo_y = x.min(axis=0), y.min(axis=0)
    box = tuple((x.max(axis=0) - lo_x + y.max(axis=0) - lo_y + 1).tolist())
    if box[0] * box[1] > max_support:
        return product(a, b, max_support)
    shape = tuple(_length(n) for n in box)

    def grid(z, lo, weight):
        out = np.zeros(shape)
        out[tuple((z - lo).T)] = weight
        return np.fft.rfft2(out)

    mass = np.fft.irfft2(grid(x, lo_x, p) * grid(y, lo_y, q), s=shape)
    count = np.fft.irfft2(grid(x, lo_x, 1.0) * grid(y, lo_y, 1.0), s=shape)
    at = np.argwhere(count[: box[0], : box[1]] > 0.5)
    return upright(at + lo_x + lo_y, -lean), np.maximum(mass[tuple(at.T)], 0.0)


def tree(parts: list, join) -> tuple:
    """The product of all parts, small with small."""
    while len(parts) > 1:
        parts = [join(parts[k], parts[k + 1]) if k + 1 < len(parts) else parts[k] for k in range(0, len(parts), 2)]
    return parts[0]


def measures_of(piece) -> list[tuple[np.ndarray, np.ndarray]]:
    """(measures, probabilities) of each object of a slice."""
    inst = piece.column("inst")
    ends = inst.value_lengths().fill_null(0).to_numpy(zero_copy_only=False).cumsum().tolist()
    m, w = (x.to_numpy(zero_copy_only=False) for x in inst.flatten().flatten())
    w = w / 1000.0
    return [(m[begin:end], w[begin:end]) for begin, end in zip([0, *ends], ends, strict=False) if end > begin]


def tick_masses(slices, max_support: int) -> dict[int, tuple[np.ndarray, np.ndarray]]:
    """Tick to the distribution of the total measure of its objects; slices are in order of tick."""
    out: dict[int, tuple] = {}
    for (tick,), piece in pieces(slices, ["tick"]):
        parts = [merged(*x) for x in measures_of(piece)]
        if parts:
            out[tick] = tree([*([out[tick]] if tick in out else []), *parts], lambda a, b: added(a, b, max_support))
    return out


def salted(objects: DataFrame, by: list[str], salts: int, *more: str) -> DataFrame:
    """Objects of a tick share a salt."""
    return objects.select(*by, F.pmod(F.col("tick"), F.lit(salts)).cast("int").alias("salt"), "tick", "inst", *more)


def tick_pmf(objects: DataFrame, by: list[str], max_support: int = MAX_SUPPORT) -> DataFrame:
    """(cell, tick, s, p): the total measure of a cell's objects of one tick."""
    def run(key, slices):
        for s, p in tick_masses(slices, max_support).values():
            yield s, p

    got = by_runs(objects.select(*by, "tick", "inst"), [*by, "tick"], [], "s array<long>, p array<double>", run)
    return got.select(*by, "tick", F.inline(F.arrays_zip("s", "p")))


def _flat(cells: DataFrame, by: list[str], *names: str) -> DataFrame:
    return cells.select(*by, "t_lo", "t_hi", F.inline(F.arrays_zip(*names)))


def _area(ticks: dict[int, tuple]) -> tuple[int, int, int]:
    """(mid, rows, columns) of the box of all sums: its lean is the tick in the middle."""
    spread = {t: int(s.max() - s.min()) for t, (s, _) in ticks.items()}
    total = sum(spread.values())
    mid = round(sum(t * w for t, w in spread.items()) / total) if total else 0
    return mid, total + 1, sum(abs(t - mid) * w for t, w in spread.items()) + 1


def _even(n: int) -> int:
    """The least even number from n on without a prime factor above 5."""
    def rest(k: int) -> int:
        for q in (2, 3, 5):
            while k % q == 0:
                k //= q
        return k

    n += n % 2
    while rest(n) > 1:
        n += 2
    return n


def convolved(a: np.ndarray, b: np.ndarray, most: int = SLAB):
    """(first row, rows) of the convolution of two arrays, by slabs of whole rows, about `most` points each: by transforms, of which the spectrum along the second axis is held."""
    rows, columns = (x + y - 1 for x, y in zip(a.shape, b.shape, strict=True))
    n, m = _even(rows), _even(columns)
    fa, fb = np.fft.rfft(a, m, axis=1), np.fft.rfft(b, m, axis=1)
    del a, b
    out = np.empty((rows, m // 2 + 1), dtype=complex)
    along = lambda x: np.fft.fft(np.ascontiguousarray(x.T), n)
    step = max(1, (1 << 17) // n)
    for k in range(0, m // 2 + 1, step):
        out[:, k : k + step] = np.fft.ifft(along(fa[:, k : k + step]) * along(fb[:, k : k + step]))[:, :rows].T
    del fa, fb
    step = max(1, most // m)
    for k in range(0, rows, step):
        yield k, np.maximum(np.fft.irfft(out[k : k + step], m, axis=1)[:, :columns], 0.0)


def halves(boxes: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray]:
    """Two arrays whose convolution is that of all: small with small."""
    boxes = sorted(boxes, key=lambda x: -x.size)
    while len(boxes) > 2:
        a, b = boxes.pop(), boxes.pop()
        out = np.empty([x + y - 1 for x, y in zip(a.shape, b.shape, strict=True)])
        for k, rows in convolved(a, b):
            out[k : k + len(rows)] = rows
        boxes.append(out)
        boxes.sort(key=lambda x: -x.size)
    return boxes[0], boxes[1] if len(boxes) > 1 else np.ones((1, 1))


def _tick_boxes(ticks: dict[int, tuple], mid: int, most: int = 1 << 16) -> list[np.ndarray]:
    """The masses of all ticks as arrays over boxes, from neighbours by shifts as long as a box has at most `most` points."""
    out, mass = [], np.ones((1, 1))
    for t in sorted(ticks, key=lambda t: abs(t - mid)):
        s, p = ticks[t]
        down, along = s - s.min(), (t - mid) * s
        along = along - along.min()
        if mass.size > most:
            out.append(mass)
            mass = np.ones((1, 1))
        rows, columns = mass.shape
        wider = np.zeros((rows + int(down.max()), columns + int(along.max())))
        for i, j, w in zip(down.tolist(), along.tolist(), p.tolist(), strict=True):
            wider[i : i + rows, j : j + columns] += w * mass
        mass = wider
    return [*out, mass]


def _reached(ticks: dict[int, tuple], mid: int, rows: int, columns: int) -> np.ndarray:
    """Which points of the box some choice of measures reaches, exactly: bits, row after row. Masses can't tell, as they may be below what doubles hold."""
    held = 1
    for t in sorted(ticks, key=lambda t: abs(t - mid)):
        s = np.unique(ticks[t][0])
        down, unit = s - s[0], columns + t - mid  # one unit of measure is a row down and t - mid columns along
        if mid > t:
            held <<= (mid - t) * int(down[-1])
        got = 0
        for run in np.split(down, np.flatnonzero(np.diff(down) > 1) + 1):
            part, size = held, 1
            while size < len(run):
                step = min(size, len(run) - size)
                part, size = part | part << step * unit, size + step
            got |= part << int(run[0]) * unit
        held = got
    return np.frombuffer(held.to_bytes(-(-rows * columns // 8), "little"), dtype=np.uint8)


def in_slabs(ticks: dict[int, tuple], most: int = SLAB):
    """(points, masses) of the sum of (s, tick x s) over independent ticks, every reachable point once, by slabs."""
    mid, rows, columns = _area(ticks)
    low = np.array([sum(int(f(t, s).min()) for t, (s, _) in ticks.items()) for f in (lambda t, s: s, lambda t, s: (t - mid) * s)])
    held = _reached(ticks, mid, rows, columns)
    for k, mass in convolved(*halves(_tick_boxes(ticks, mid)), most):
        begin, end = k * columns, (k + len(mass)) * columns
        at = np.flatnonzero(np.unpackbits(held[begin // 8 : -(-end // 8)], bitorder="little")[begin % 8 : begin % 8 + end - begin])
        row, column = np.divmod(at, columns)
        row += low[0] + k
        yield np.stack([row, column + low[1] + mid * row], axis=1), mass.ravel()[at]


def laid_out(ticks: dict[int, tuple], max_support: int) -> tuple[np.ndarray, np.ndarray] | None:
    """Points and masses of the sum of (s, tick x s) over independent ticks, by shifts of one array over the box of all sums; None where products of sparse points are less work or the box is too large.

    Ticks near the middle come first, as they widen the box least. Masses are sums of products, so what may be reached
    and what may not are told apart by 0, unless a product could leave the range of doubles: then the support is shifted too.
    """
    spread = {t: int(s.max() - s.min()) for t, (s, _) in ticks.items()}
    mid, rows, columns = _area(ticks)
    if rows * columns > 2 * max_support or math.prod(len(p) for _, p in ticks.values()) < rows * columns:
        return None
    least = [float(p.min()) for _, p in ticks.values()]
    thin = min(least) <= 0 or sum(map(math.log10, least)) < -290
    mass, held = np.ones((1, 1)), np.ones((1, 1), dtype=bool)
    low = np.zeros(2, dtype=np.int64)
    for t in sorted(ticks, key=lambda t: abs(t - mid)):
        s, p = ticks[t]
        down = s - s.min()
        along = (t - mid) * s
        low += (int(s.min()), int(along.min()))
        along = along - along.min()
        rows, columns = mass.shape
        shape = (rows + spread[t], columns + abs(t - mid) * spread[t])
        wider, reached = np.zeros(shape), np.zeros(shape if thin else (0, 0), dtype=bool)
        for i, j, w in zip(down.tolist(), along.tolist(), p.tolist(), strict=True):
            wider[i : i + rows, j : j + columns] += w * mass
            if thin:
                reached[i : i + rows, j : j + columns] |= held
        mass, held = wider, reached
    at = np.argwhere(held if thin else mass)
    if len(at) > max_support:
        raise _refused(max_support)
    return upright(at + low, -mid), mass[tuple(at.T)]


def by_lattice(objects: DataFrame, by: list[str], fields: str, give, salts: int = 8, kernel: str = "direct", max_support: int = MAX_SUPPORT, beside: DataFrame | None = None, slabs: bool = False) -> DataFrame:
    """(cell, fields): the rows that give(t_lo, t_hi, points, masses) makes of a cell's distribution, where it is made: ticks by (cell, salt), then one cell after the other.

    slabs: give(t_lo, t_hi, slabs) gets an iterator of (points, masses); boxes above `max_support` come as several slabs and are refused above MAX_BOX only. beside: rows of arrays (cell, s0, s1, p), which give gets as a fifth argument, as a list of (points, masses).
    """
    join, paired = {"direct": product, "fft": fft_product}[kernel], beside is not None

    def partial(key, slices):
        for tick, (s, p) in tick_masses(slices, max_support).items():
            yield tick, s, p

    def run(key, slices):
        ticks, others = {}, []
        for piece in slices:
            for k, (t, s, p) in enumerate(zip(piece.column("tick").to_pylist(), piece.column("s"), piece.column("p"), strict=True)):
                if t is None:
                    others.append((np.stack([s.values.to_numpy(), piece.column("s1")[k].values.to_numpy()], axis=1), p.values.to_numpy()))
                else:
                    ticks[t] = s.values.to_numpy(), p.values.to_numpy()
        if slabs:
            _, rows, columns = _area(ticks)
            if max_support < rows * columns <= MAX_BOX and math.prod(len(p) for _, p in ticks.values()) > max_support:
                yield from give(min(ticks), max(ticks), in_slabs(ticks, min(SLAB, max_support)), *([others] if paired else []))
                return
        got = laid_out(ticks, max_support) if kernel == "direct" else None
        if got is None:
            got = tree([(np.stack([s, t * s], axis=1), p) for t, (s, p) in ticks.items()], lambda a, b: join(a, b, max_support))
        yield from give(min(ticks), max(ticks), *([iter([got])] if slabs else got), *([others] if paired else []))

    ticks = by_runs(salted(objects, by, salts), [*by, "salt"], ["tick"], "tick long, s array<long>, p array<double>", partial).drop("salt")
    if paired:
        rows = beside.select(*by, F.lit(None).cast("long").alias("tick"), F.col("s0").alias("s"), "p", "s1")
        ticks = ticks.withColumn("s1", F.lit(None).cast("array<long>")).unionByName(rows)
    return by_runs(ticks, by, ["tick"], fields, run)


def _rows(chunk: int | None):
    """A distribution as rows of arrays, of at most `chunk` points each."""
    def give(t_lo, t_hi, points, mass):
        n = chunk or len(mass)
        for k in range(0, len(mass), n):
            yield t_lo, t_hi, points[k : k + n, 0], points[k : k + n, 1], mass[k : k + n]

    return give


def sum_arrays(objects: DataFrame, by: list[str], salts: int = 8, kernel: str = "direct", max_support: int = MAX_SUPPORT, chunk: int | None = None) -> DataFrame:
    """The distribution of each cell as one row of arrays, or as several of at most `chunk` points."""
    whole = _rows(chunk)
    if not chunk:
        return by_lattice(objects, by, LATTICE, whole, salts, kernel, max_support)
    give = lambda t_lo, t_hi, slabs: (row for points, mass in slabs for row in whole(t_lo, t_hi, points, mass))
    return by_lattice(objects, by, LATTICE, give, salts, kernel, max_support, slabs=True)


def multiplied(cells: DataFrame, by: list[str], order: list[str], join=product, max_support: int = MAX_SUPPORT, chunk: int | None = None) -> DataFrame:
    """The product of the array rows of each coarser cell, `by`: one row of arrays, or several of at most `chunk` points."""
    def merge(key, slices):
        lo, hi, whole = [], [], None
        for piece in slices:
            for t_lo, t_hi, s0, s1, p in zip(*(piece.column(c) for c in ("t_lo", "t_hi", "s0", "s1", "p")), strict=True):
                lo.append(t_lo.as_py())
                hi.append(t_hi.as_py())
                part = (np.stack([s0.values.to_numpy(), s1.values.to_numpy()], axis=1), p.values.to_numpy())
                whole = part if whole is None else join(whole, part, max_support)
        yield from _rows(chunk)(min(lo), max(hi), *whole)

    return by_runs(cells, by, order, LATTICE, merge)


def sum_pmf(objects: DataFrame, by: list[str], salts: int = 8, kernel: str = "direct", max_support: int = MAX_SUPPORT) -> DataFrame:
    """(cell, t_lo, t_hi, s0, s1, p), ticks global: by tick and (cell, salt), then by cell."""
    return _flat(sum_arrays(objects, by, salts, kernel, max_support, CHUNK), by, "s0", "s1", "p")


def support(objects: DataFrame, by: list[str], salts: int = 8, max_support: int = MAX_SUPPORT) -> DataFrame:
    """(cell, points): how many points each cell's distribution has, counted where it is made."""
    return by_lattice(objects, by, "points long", lambda t_lo, t_hi, points, mass: [(len(mass),)], salts, max_support=max_support)


def to_arrays(sums: DataFrame, by: list[str]) -> DataFrame:
    """One row of arrays a cell from flat rows, points in order."""
    points = F.array_sort(F.collect_list(F.struct("s0", "s1", "p"))).alias("x")
    return sums.groupBy(*by, "t_lo", "t_hi").agg(points).select(*by, "t_lo", "t_hi", F.col("x.s0"), F.col("x.s1"), F.col("x.p"))


def roll_up(sums: DataFrame, by: list[str], child: list[str], max_support: int = MAX_SUPPORT) -> DataFrame:
    """The distribution of a coarser cell from those of its independent children."""
    return _flat(multiplied(to_arrays(sums, [*by, *child]), by, child, product, max_support, CHUNK), by, "s0", "s1", "p")


def to_lines(sums: DataFrame, step: float = 1.0) -> DataFrame:
    """Adds eta and theta of each point; null slope for a window of one tick."""
    t = F.col("t_hi") - F.col("t_lo") + 1
    local = F.col("s1") - (F.col("t_lo") - 1) * F.col("s0")
    eta = F.when(t > 1, 6.0 * (2 * local - (t + 1) * F.col("s0")) / F.nullif(t * t * t - t, F.lit(0)) * step)
    theta = F.col("s0") * step / t - F.coalesce(eta, F.lit(0.0)) * (t + 1) / 2.0
    return sums.withColumn("eta", eta).withColumn("theta", theta)


def _lines_of(t_lo: int, t_hi: int, points: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Slope and intercept of each point of a window of several ticks, by the terms of `to_lines`."""
    t = t_hi - t_lo + 1
    s0, s1 = points[:, 0], points[:, 1]
    eta = 6.0 * (2 * (s1 - (t_lo - 1) * s0) - (t + 1) * s0) / (t * t * t - t)
    return eta, s0 / t - eta * (t + 1) / 2.0


def line_moments(objects: DataFrame, by: list[str], salts: int = 8, max_support: int = MAX_SUPPORT) -> DataFrame:
    """The five moments of each cell's distribution of lines, summed over all its points where it is made; none for windows of one tick."""
    def give(t_lo, t_hi, slabs):
        if t_hi > t_lo:
            sums = np.zeros(5)
            for points, mass in slabs:
                e, t = _lines_of(t_lo, t_hi, points)
                pe, pt = mass * e, mass * t
                sums += pe.sum(), pt.sum(), (pe * e).sum(), (pt * t).sum(), (pe * t).sum()
            e_eta, e_theta, ee, tt, et = sums.tolist()
            yield e_eta, e_theta, ee - e_eta**2, tt - e_theta**2, et - e_eta * e_theta

    return by_lattice(objects, by, "e_eta double, e_theta double, v_eta double, v_theta double, cov double", give, salts, max_support=max_support, slabs=True)


def binned_lines(objects: DataFrame, by: list[str], d_eta: float, d_theta: float, salts: int = 8, max_support: int = MAX_SUPPORT) -> DataFrame:
    """`binned` lines of objects: every point is put into its bin where it is made, so that bins travel instead of points."""
    def bins(e, t, mass):
        width = int(t.max() - t.min()) + 1
        key, p = merged((e - e.min()) * width + t - t.min(), mass)
        return key // width + e.min(), key % width + t.min(), p

    def give(t_lo, t_hi, slabs):
        if t_hi > t_lo:
            own = []
            for points, mass in slabs:
                e, t = _lines_of(t_lo, t_hi, points)
                own.append(bins(np.floor(e / d_eta + 0.5).astype(np.int64), np.floor(t / d_theta + 0.5).astype(np.int64), mass))
            e, t, p = bins(*map(np.concatenate, zip(*own, strict=True)))
            yield e * d_eta, t * d_theta, p

    cells = by_lattice(objects, by, "eta array<double>, theta array<double>, p array<double>", give, salts, max_support=max_support, slabs=True)
    return cells.select(*by, F.inline(F.arrays_zip("eta", "theta", "p")))


def windows(objects: DataFrame, by: list[str]) -> DataFrame:
    return objects.groupBy(*by).agg(F.min("tick").alias("t_lo"), F.max("tick").alias("t_hi"))


def slope_pmf(objects: DataFrame, by: list[str], salts: int = 8, max_support: int = MAX_SUPPORT) -> DataFrame:
    """(cell, t_lo, t_hi, z, p): eta = 6 z / (T^3 - T), z = sum of (2K - T - 1) M. One dimension only, by (cell, salt), then by cell."""
    placed = with_cells(objects.select(*by, "tick", "inst"), windows(objects, by), by)
    fields = "t_lo long, t_hi long, z array<long>, p array<double>"
    plus = lambda a, b: added(a, b, max_support)

    def partial(key, slices):
        own, lo, hi = [], None, None
        for piece in slices:
            lo, hi = piece.column("t_lo")[0].as_py(), piece.column("t_hi")[0].as_py()
            own.append(piece)
        terms = [merged((2 * t - lo - hi) * s, p) for t, (s, p) in tick_masses(own, max_support).items()]
        if terms:
            yield lo, hi, *tree(terms, plus)

    def merge(key, slices):
        whole = None
        for piece in slices:
            for z, p in zip(piece.column("z"), piece.column("p"), strict=True):
                part = (z.values.to_numpy(), p.values.to_numpy())
                whole = part if whole is None else plus(whole, part)
        yield piece.column("t_lo")[0].as_py(), piece.column("t_hi")[0].as_py(), *whole

    partials = by_runs(salted(placed, by, salts, "t_lo", "t_hi"), [*by, "salt"], ["tick"], fields, partial)
    return _flat(by_runs(partials, by, ["salt"], fields, merge), by, "z", "p")


def _masses(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Masses of the sum of two independent values on one grid; small noise of the transform is cut at zero."""
    n = len(a) + len(b) - 1
    if min(len(a), len(b)) <= 32:
        return np.convolve(a, b)
    size = 1 << (n - 1).bit_length()
    return np.maximum(np.fft.irfft(np.fft.rfft(a, size) * np.fft.rfft(b, size), size)[:n], 0.0)


def _tick_arrays(objects: DataFrame, by: list[str], salts: int) -> DataFrame:
    """(cell, salt, tick, m_lo, mass): the total measure of a tick's objects, as masses from the least total on."""
    def partial(key, slices):
        held: dict[int, tuple[int, np.ndarray]] = {}
        for (tick,), piece in pieces(slices, ["tick"]):
            parts, low = [], 0
            for m, w in measures_of(piece):
                low += int(m.min())
                parts.append(np.bincount(m - m.min(), weights=w))
            if tick in held:
                low, parts = low + held[tick][0], [held[tick][1], *parts]
            if parts:
                held[tick] = low, tree(parts, _masses)
        for tick, (low, mass) in held.items():
            yield tick, low, mass

    return by_runs(salted(objects, by, salts), [*by, "salt"], ["tick"], "tick long, m_lo long, mass array<double>", partial)


def _ticks_of(piece) -> list[tuple[int, int, np.ndarray]]:
    return [(t, low, mass.values.to_numpy()) for t, low, mass in zip(piece.column("tick").to_pylist(), piece.column("m_lo").to_pylist(), piece.column("mass"), strict=True)]


def tails(objects: DataFrame, by: list[str], tau, direction: str = "rise", of: str = "eta", salts: int = 8, max_support: int = MAX_SUPPORT) -> DataFrame:
    """(cell, prob): the exact mass whose slope or intercept qualifies, summed where the distribution is made; between takes tau as (least, greatest).

    Either is one dimension: slope 6 z / (T^3 - T) with z = sum of (2K - T - 1) M, intercept 2 z / (T^2 - T) with z = sum of (2T - 3K + 1) M.
    Nothing is rounded, and the points of a cell stay in its task. Windows of one tick have no line and no row.
    """
    hit = {"rise": lambda x: x >= tau, "fall": lambda x: x <= tau, "either": lambda x: np.abs(x) >= tau, "between": lambda x: (x >= tau[0]) & (x <= tau[1])}[direction]

    def run(key, slices):
        ticks = [x for piece in slices for x in _ticks_of(piece)]
        lo, hi = min(x[0] for x in ticks), max(x[0] for x in ticks)
        t = hi - lo + 1
        if t < 2:
            return
        terms, low = [np.ones(1)], 0
        for tick, m_lo, mass in ticks:
            k = tick - lo + 1
            c = 2 * k - t - 1 if of == "eta" else 2 * t - 3 * k + 1
            low += c * m_lo + min(0, c * (len(mass) - 1))
            if c:
                spaced = np.zeros(abs(c) * (len(mass) - 1) + 1)
                spaced[:: abs(c)] = mass if c > 0 else mass[::-1]
                terms.append(spaced)
        if sum(map(len, terms)) > 16 * max_support:
            raise _refused(16 * max_support)
        p = tree(terms, _masses)
        z = low + np.arange(len(p))
        yield (float(p[hit(6.0 * z / (t**3 - t) if of == "eta" else 2.0 * z / (t * t - t))].sum()),)

    return by_runs(_tick_arrays(objects, by, salts).drop("salt"), by, ["tick"], "prob double", run)


def _enclosed(ticks: list[tuple[int, int, np.ndarray]], tau: float, bins: int, split: bool, tau_p: float | None, max_bins: int, sign: int) -> tuple:
    """(p_low, p_high, p_mid, decided_by) of P(sign x slope >= tau) from (tick, least total, masses) of each tick."""
    lo, hi = min(x[0] for x in ticks), max(x[0] for x in ticks)
    t = hi - lo + 1
    if t < 2:
        return None, None, None, None
    terms, low = [], 0  # (step, masses): steps of a term above its least value
    for tick, m_lo, mass in ticks:
        c = sign * (2 * tick - lo - hi)
        low += c * m_lo + min(0, c * (len(mass) - 1))
        if c:
            terms.append((abs(c), mass if c > 0 else mass[::-1]))
    span = sum(step * (len(mass) - 1) for step, mass in terms)
    need = tau * (t**3 - t) / 6 - low
    if need <= 0 or need > span + 1e-6 or not terms:
        sure = float(need <= 0)
        return sure, sure, sure, "bracket"

    def tail(mode: str, width: int) -> float:
        parts = []
        for step, mass in terms:
            x = step * np.arange(len(mass), dtype=np.int64)
            if mode == "split":
                share = (x % width) / width
                parts.append(np.bincount(x // width, weights=mass * (1 - share), minlength=int(x[-1] // width) + 2) + np.bincount(x // width + 1, weights=mass * share))
            else:
                parts.append(np.bincount(x // width if mode == "down" else -(-x // width), weights=mass))
        return float(np.clip(tree(parts, _masses)[int(np.ceil(need / width - 1e-9)) :].sum(), 0, 1))

    size = min(max_bins, max(bins, 1 << int(np.ceil(np.log2(8 * len(terms) ** 1.5)))))
    while True:
        width = max(1, -(-span // size))
        if split:
            p = tail("split", width)
            return p, p, p, "estimate"
        if width == 1:  # no rounding: one tail, compared at nine places like the exact one
            p = round(tail("down", 1), 9)
            return p, p, p, "bracket"
        p_low, p_high = max(0.0, tail("down", width) - 1e-9), min(1.0, tail("up", width) + 1e-9)
        if tau_p is None or not p_low <= tau_p < p_high:
            return p_low, p_high, None, "bracket"
        if 2 * size > max_bins:
            break
        size *= 2
    mean = var = third = 0.0
    for step, mass in terms:
        x = step * np.arange(len(mass))
        mu = float((x * mass).sum())
        mean, var, third = mean + mu, var + float(((x - mu) ** 2 * mass).sum()), third + float((np.abs(x - mu) ** 3 * mass).sum())
    p, radius = math.erfc((need - mean) / math.sqrt(2 * var)) / 2, 0.56 * third / var**1.5
    p_low, p_high = max(p_low, p - radius), min(p_high, p + radius)
    if not p_low <= tau_p < p_high:
        return p_low, p_high, p, "band"
    return p_low, p_high, tail("split", width), "estimate"


def slope_bracket(objects: DataFrame, by: list[str], tau: Column, bins: int = 1 << 14, split: bool = False, tau_p: float | None = None, salts: int = 8, max_bins: int = 1 << 22, direction: str = "rise") -> DataFrame:
    """(cell, p_low, p_high) around P(eta >= tau), for cells of any support; tau: an expression of the cell columns.

    Objects of a tick are added exactly, by (cell, salt); a cell then adds one term a tick, so what is
    rounded does not grow with its objects. Bins grow with the terms. With tau_p, they double until tau_p is
    outside the bracket, or a bin is one lattice point and the bracket exact. Cells that `max_bins` leave
    open take the normal band. Adds p_mid and decided_by then: bracket, band, or estimate where
    nothing certified decides and p_mid is the split estimate. direction `fall` asks for P(eta <= tau).
    """
    def run(key, slices):
        ticks, tau_of = [], None
        for piece in slices:
            tau_of = piece.column("tau")[0].as_py()
            ticks += _ticks_of(piece)
        sign = {"rise": 1, "fall": -1}[direction]
        got = _enclosed(ticks, sign * tau_of, bins, split, tau_p, max_bins, sign)
        yield got if tau_p is not None else got[:2]

    ticks = _tick_arrays(objects, by, salts)
    more = ", p_mid double, decided_by string" if tau_p is not None else ""
    return by_runs(ticks.withColumn("tau", tau.cast("double")).drop("salt"), by, ["tick"], "p_low double, p_high double" + more, run)


class RoundedLines:
    """A distribution of lines on integer points, as an array over their bounding box."""

    def __init__(self):
        self.low, self.mass = np.zeros(2, dtype=np.int64), np.ones((1, 1))
        self.lo = self.hi = None

    def _moved(self, a: tuple, b: tuple, measures) -> None:
        """Each line goes to (a0 eta + a1 theta + a2 m, likewise b), rounded, for each alternative m."""
        at = np.nonzero(self.mass)
        p = self.mass[at]
        eta, theta = (x + lo for x, lo in zip(at, self.low.tolist(), strict=True))
        x, y = a[0] * eta + a[1] * theta, b[0] * eta + b[1] * theta
        ends = [(np.floor(x + a[2] * m + 0.5).astype(np.int64), np.floor(y + b[2] * m + 0.5).astype(np.int64), w) for m, w in measures]
        low = np.array([min(e.min() for e, _, _ in ends), min(t.min() for _, t, _ in ends)])
        shape = np.array([max(e.max() for e, _, _ in ends), max(t.max() for _, t, _ in ends)]) - low + 1
        if shape[0] * shape[1] > 16 * MAX_SUPPORT:
            raise _refused(16 * MAX_SUPPORT)
        out = np.zeros(int(shape[0] * shape[1]))
        for e, t, w in ends:
            key = (e - low[0]) * shape[1] + t - low[1]
            out += np.bincount(key, weights=p * w, minlength=len(out))
        self.low, self.mass = low, out.reshape(tuple(shape))

    def arrive(self, k: int, measures: list[tuple[float, float]]) -> None:
        nothing = [(0, 1.0)]
        if self.lo is None:
            self._moved((1, 0, 0), (0, 1, 1), measures)
            self.lo = self.hi = k
            return
        while self.lo > k:  # an empty tick on the left: the line read backwards, lengthened, and turned again
            t = self.hi - self.lo + 1
            c1, c2, d1, d2 = (t - 4) / (t + 2), -6 / ((t + 1) * (t + 2)), 2, (t + 3) / (t + 1)
            e, th = (-c1 + c2 * (t + 1), c2), (-d1 + d2 * (t + 1), d2)
            self._moved((-e[0], -e[1], 0), (th[0] + (t + 2) * e[0], th[1] + (t + 2) * e[1], 0), nothing)
            self.lo -= 1
        while self.hi < k:
            t = self.hi - self.lo + 1
            arriving = measures if self.hi == k - 1 else nothing
            self._moved(((t - 4) / (t + 2), -6 / ((t + 1) * (t + 2)), 6 / ((t + 1) * (t + 2))), (2, (t + 3) / (t + 1), -2 / (t + 1)), arriving)
            self.hi += 1
            if self.hi == k:
                return
        t, at = self.hi - self.lo + 1, k - self.lo + 1
        x, y = (0, 1) if t == 1 else (6 * (2 * at - t - 1) / (t**3 - t), 2 * (2 * t - 3 * at + 1) / (t * (t - 1)))
        self._moved((1, 0, x), (0, 1, y), measures)


def per_step(objects: DataFrame, by: list[str], order: list[str]) -> DataFrame:
    """(cell, n, eta, theta, p) with slope and intercept rounded to integers after each object; objects in order of arrival."""
    def run(key, slices):
        lines, n = RoundedLines(), 0
        for piece in slices:
            for k, (m, w) in zip(piece.column("tick").to_pylist(), measures_of(piece), strict=True):
                m, w = merged(m, w)
                lines.arrive(k, list(zip(m.tolist(), w.tolist(), strict=True)))
                n += 1
        at = np.nonzero(lines.mass)
        yield n, (at[0] + lines.low[0]).astype(float), (at[1] + lines.low[1]).astype(float), lines.mass[at]

    got = by_runs(objects.where("size(inst) > 0"), by, order, "n long, eta array<double>, theta array<double>, p array<double>", run)
    return got.select(*by, "n", F.inline(F.arrays_zip("eta", "theta", "p")))


def binned(lines: DataFrame, by: list[str], d_eta: float, d_theta: float) -> DataFrame:
    """Rounds lines for output only."""
    snap = lambda c, d: (F.floor(F.col(c) / d + 0.5) * d).alias(c)
    return lines.select(*by, snap("eta", d_eta), snap("theta", d_theta), "p").groupBy(*by, "eta", "theta").agg(F.sum("p").alias("p"))


def trimmed(pmf: DataFrame, by: list[str], value: str, epsilon: float) -> DataFrame:
    """Drops the least likely points of a cell, of at most `epsilon` mass together."""
    lost = F.sum("p").over(Window.partitionBy(*by).orderBy("p", value).rowsBetween(Window.unboundedPreceding, 0))
    return pmf.withColumn("lost", lost).where(F.col("lost") > epsilon).drop("lost")
