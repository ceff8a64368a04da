"""The transforms of one long vector: four-step, six-step, minimal scratch, two passes, and any number of factors."""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from ..functions import kernels, roots
from ..plans import planner
from ..plans.planner import choose_io_rows, plan_transform
from ..schemas import POINTS, ROWS
from . import stages, transpose
from .store import materialize
from .two_pass import locate, two_pass  # noqa: F401


def _tasks(points: DataFrame) -> int:
    return int(points.sparkSession.conf.get("spark.sql.shuffle.partitions", "8"))


def _more_steps(points: DataFrame, n: int, sign: int, kernel: str, scale: bool) -> DataFrame | None:
    """The transform in three or more factors, if rows of two don't fit into a task's buffer."""
    if n < 1 or 32 * planner.LEAST_ROWS * max(planner.choose_factors(n)) <= planner.TASK_BYTES:
        return None
    factors = [f for f in planner.choose_levels(n, planner.TASK_BYTES) if f > 1]
    if len(factors) <= 2 or 32 * max(factors) > planner.TASK_BYTES:
        return None
    out = multi_step(points, n, factors, sign, kernel)
    return out.withColumns({c: F.col(c) / n for c in ("re", "im")}) if scale else out


def four_step(points: DataFrame, n: int, n1: int | None = None, n2: int | None = None, sign: int = -1, io_rows: int | None = None, vec_rows: int | None = None, kernel: str = "autosort", root_scheme: str = "dynamic", fuse_twiddle: bool = True, scale: bool = False) -> DataFrame:
    """Row transforms, phases, transposition, row transforms; in natural order. Two exchanges.

    ``fuse_twiddle=False`` writes the tiles out before the phases are turned, a sweep more. Without given factors, more
    than two are taken where rows don't fit into a task's buffer.
    """
    if n1 is None and n2 is None and (out := _more_steps(points, n, sign, kernel, scale)) is not None:
        return out
    plan = plan_transform(n, "four_step", _tasks(points), n1=n1, n2=n2, io_rows=io_rows, vec_rows=vec_rows, kernel=kernel, roots=root_scheme, sign=sign, scale=scale)
    tiles = stages.row_batch_stage(points, plan, fuse_twiddle)
    if not fuse_twiddle:
        tiles = stages.twiddle_stage(materialize(tiles), plan)
    return stages.column_batch_stage(tiles, plan)


def inverse(points: DataFrame, n: int, scale: bool = True, **options) -> DataFrame:
    return four_step(points, n, sign=1, scale=scale, **options)


def minimal_scratch(points: DataFrame, n: int, sign: int = -1, io_rows: int | None = None, vec_rows: int | None = None, kernel: str | None = None, store: str = "parquet", deinterleave: str = "cycles", scale: bool = False, physical: bool = True) -> DataFrame:
    """Three sweeps for a square matrix, four for one twice as tall, each between stores; physically ordered.

    n must be a square or twice a square, as every power of two is. The kernel is the one in place where the sides are
    powers of two, if none is named.
    """
    side = int(round((n if int(n**0.5) ** 2 == n else n / 2) ** 0.5))
    if side * side not in (n, n / 2):
        raise ValueError("n must be a square or twice a square")
    n1, n2 = n // side, side
    b = io_rows or choose_io_rows(n1, n2, _tasks(points))
    while side % b:  # tiles must be square throughout
        b -= 1
    kernel = kernel or ("inplace" if side & (side - 1) == 0 else "autosort")
    plan = plan_transform(n, "minimal_scratch", n1=n1, n2=n2, io_rows=b, vec_rows=vec_rows, kernel=kernel, sign=sign, scale=scale, store=store)
    tiles = materialize(stages.row_batch_stage(points, plan), store)
    turned = transpose.square(tiles) if n1 == n2 else transpose.two_to_one(tiles, n2 // b, b, deinterleave, store)
    out = stages.column_batch_stage(materialize(turned, store), plan, transposed=False)
    return stages.order_physical(out, n=n) if physical else out


def rows_of(points: DataFrame, row, pos) -> DataFrame:
    """Points to whole rows, ordered by position."""
    cells = points.select("series_id", row.alias("row"), pos.alias("pos"), "re", "im")
    packed = cells.groupBy("series_id", "row").agg(F.sort_array(F.collect_list(F.struct("pos", "re", "im"))).alias("c"))
    return packed.select("series_id", "row", F.col("c.re").alias("re"), F.col("c.im").alias("im"))


def batch_fft(rows: DataFrame, length: int | None = None, sign: int = -1, kernel: str = "autosort", vec_rows: int | None = None, twiddle_n: int | None = None) -> DataFrame:
    """Simultaneous transforms of whole rows; no exchange. Rows of one length are transformed together.

    ``twiddle_n`` also turns the phase of place c of row j by the root of j * c of that order.
    """
    schema = pa.schema([("series_id", pa.int64()), ("row", pa.int64()), ("re", pa.list_(pa.float64())), ("im", pa.list_(pa.float64()))])

    def run(iterator):
        for batch in iterator:
            sizes = np.array([len(x) for x in batch.column("re")])
            for size in np.unique(sizes):
                if length is not None and size != length:
                    raise ValueError(f"a row has {size} points where {length} are needed")
                own = batch.take(pa.array(np.flatnonzero(sizes == size)))
                if not size:
                    yield own.select(schema.names)
                    continue
                re, im = (np.stack([np.asarray(v.values, float) for v in own.column(c)]) for c in ("re", "im"))
                re, im = kernels.transform(re, im, sign, kernel, vec_rows)
                if twiddle_n:
                    c, s = roots.unit(np.outer(own.column("row").to_numpy(), np.arange(size)), twiddle_n, sign)
                    re, im = re * c - im * s, re * s + im * c
                yield pa.RecordBatch.from_arrays([own.column("series_id"), own.column("row"), pa.array(list(re), schema.field("re").type), pa.array(list(im), schema.field("im").type)], schema=schema)

    return rows.select("series_id", "row", "re", "im").mapInArrow(run, ROWS)


def points_of(rows: DataFrame, idx) -> DataFrame:
    """Rows to points; ``idx`` is made from ``row`` and ``pos``."""
    cells = rows.select("series_id", "row", F.posexplode(F.arrays_zip("re", "im")).alias("pos", "c"))
    return cells.select("series_id", idx.cast("long").alias("idx"), F.col("c.re").alias("re"), F.col("c.im").alias("im"))


def six_step(points: DataFrame, n: int, n1: int | None = None, n2: int | None = None, sign: int = -1, kernel: str = "autosort", scale: bool = False) -> DataFrame:
    """Three transpositions around two steps on whole rows, one row a record: transforms never share a group."""
    plan = plan_transform(n, "six_step", n1=n1, n2=n2)
    rows = rows_of(points, F.col("idx") % plan.n1, F.expr(f"idx div {plan.n1}"))
    rows = batch_fft(rows, plan.n2, sign, kernel, twiddle_n=n)
    turned = rows_of(points_of(rows, F.col("row") + F.lit(plan.n1) * F.col("pos")), F.expr(f"idx div {plan.n1}"), F.col("idx") % plan.n1)
    out = points_of(batch_fft(turned, plan.n1, sign, kernel), F.col("row") + F.lit(plan.n2) * F.col("pos"))
    if scale:
        out = out.withColumns({"re": F.col("re") / n, "im": F.col("im") / n})
    return stages.order_physical(out, n=n)


def passes(points: DataFrame, n: int, factors: list, sign: int = -1) -> DataFrame:
    """One exchange a factor, in the engine's own expressions; natural order at the end.

    A pass sums the points whose remaining index differs in one digit, turns phases, and moves that digit to the output
    address. Two factors make the relational four-step; factors of 2, 4 or 8 make the many-pass methods. A factor that is
    itself a list is one step: its points meet by one exchange, and its passes run without another.
    """
    steps = [f if isinstance(f, list) else [f] for f in factors]
    if int(np.prod([f for step in steps for f in step])) != n:
        raise ValueError("the factors must multiply to n")
    at, left, done, group = points.select("series_id", F.lit(0).cast("long").alias("u"), F.col("idx").alias("t"), "re", "im"), n, 1, []
    for step, own in zip(factors, steps, strict=True):
        if isinstance(step, list):
            group = ["group"]
            at = at.withColumn("group", F.xxhash64("series_id", "u", F.expr(f"t % {left // int(np.prod(own))}"))).repartition("group")
        for f in own:
            rest = left // f
            wide = at.select("series_id", *group, "u", F.expr(f"t div {rest}").alias("a"), F.expr(f"t % {rest}").alias("t"), "re", "im", F.explode(F.sequence(F.lit(0), F.lit(f - 1))).alias("v"))
            c, s = roots.direct(F.col("a"), F.col("v"), f, sign)
            sums = wide.groupBy("series_id", *group, "u", "t", "v").agg(F.sum(F.col("re") * c - F.col("im") * s).alias("re"), F.sum(F.col("re") * s + F.col("im") * c).alias("im"))
            c, s = roots.direct(F.col("t"), F.col("v"), left, sign)
            at = sums.select("series_id", *group, (F.col("u") + F.lit(done) * F.col("v")).alias("u"), "t", (F.col("re") * c - F.col("im") * s).alias("re"), (F.col("re") * s + F.col("im") * c).alias("im"))
            left, done = rest, done * f
        at, group = at.drop(*group), []
    return at.select("series_id", F.col("u").alias("idx"), "re", "im")


def _short_factors(n: int, most: int = 16) -> list[int]:
    """Prime factors of n, gathered to products of ``most`` at most."""
    out = [1]
    for p in sorted(kernels.prime_factors(n), reverse=True):
        at = next((i for i, f in enumerate(out) if f * p <= most), None)
        if at is None:
            out.append(p)
        else:
            out[at] *= p
    return [f for f in out if f > 1] or [1]


def four_step_relational(points: DataFrame, n: int, n1: int | None = None, n2: int | None = None, sign: int = -1) -> DataFrame:
    """The four steps as grouped sums over joins with a range: no Python in the plan.

    The points of a row, and later of a column, meet by one exchange, and their transform is summed factor by factor, so a
    point is repeated as often as a factor says and not as often as the row is long.
    """
    plan = plan_transform(n, "relational", n1=n1, n2=n2)
    return passes(points, n, [_short_factors(plan.n2), _short_factors(plan.n1)], sign)


def _digit_step(f: int, left: int, done: int, sign: int, kernel: str):
    """Transforms over one digit of base f, for all groups of a task at once."""
    rest = left // f

    def run(key, t):
        u, pos = t.column("u").to_numpy(), t.column("t").to_numpy()
        order = np.lexsort((pos // rest, pos % rest, u))
        if len(order) % f:
            raise ValueError("indexes must be 0..n-1, each once")
        re, im = (t.column(c).to_numpy()[order].reshape(-1, f) for c in ("re", "im"))
        u, pos = u[order].reshape(-1, f)[:, :1], (pos[order] % rest).reshape(-1, f)[:, :1]
        re, im = kernels.transform(re, im, sign, kernel)
        v = np.arange(f)[None]
        c, s = roots.unit(pos * v, left, sign)
        out = [np.full(re.size, key[1].as_py()), (u + done * v).ravel(), np.repeat(pos, f), (re * c - im * s).ravel(), (re * s + im * c).ravel()]
        return pa.table(dict(zip(("series_id", "u", "t", "re", "im"), map(pa.array, out), strict=True)))

    return run


def multi_step(points: DataFrame, n: int, factors: list[int], sign: int = -1, kernel: str = "autosort") -> DataFrame:
    """Three or more factors: one exchange each, every group is a batch of short rows in one task."""
    if int(np.prod(factors)) != n:
        raise ValueError("the factors must multiply to n")
    state = "series_id long, u long, t long, re double, im double"
    at, left, done = points.select("series_id", F.lit(0).cast("long").alias("u"), F.col("idx").alias("t"), "re", "im"), n, 1
    for f in factors:
        rest = left // f
        groups = max(1, n // f // max(1, (1 << 18) // f))

        keyed = at.withColumn("part", F.pmod(F.xxhash64("u", F.expr(f"t % {rest}")), F.lit(groups)).cast("int")).repartitionById(groups, "part")
        at = keyed.groupBy("part", "series_id").applyInArrow(_digit_step(f, left, done, sign, kernel), state)
        left, done = rest, done * f
    return at.select("series_id", F.col("u").alias("idx"), "re", "im")


def round_trip(points: DataFrame, n: int, method=four_step, **options) -> DataFrame:
    """(series_id, idx, re, im, err): forward, then inverse with scaling, against the input."""
    back = method(method(points, n, sign=-1, **options), n, sign=1, scale=True, **options)
    was = points.select("series_id", "idx", F.col("re").alias("re0"), F.col("im").alias("im0"))
    return back.join(was, ["series_id", "idx"]).select("series_id", "idx", "re", "im", F.hypot(F.col("re") - F.col("re0"), F.col("im") - F.col("im0")).alias("err"))


#: Places and bins of a task of the definition at most, and bins that are summed at once.
NAIVE_POINTS, NAIVE_BINS, NAIVE_AT_ONCE = 1 << 22, 1 << 16, 256


def _naive_places(n: int, size: int):
    """The points of a block of places as one row; no imaginary parts where all are zero."""
    cells = pa.list_(pa.float64())

    def run(key, t):
        series, place = (k.as_py() for k in key)
        have = min(size, n - place * size)
        at = t.column("t").to_numpy() - place * size
        re, im = (np.bincount(at, t.column(c).to_numpy(), have) for c in ("re", "im"))
        return pa.table({"series_id": pa.array([series], pa.int64()), "place": pa.array([place], pa.int64()), "re": pa.array([re], cells), "im": pa.array([im if im.any() else None], cells)})

    return run


def _naive_block(n: int, sign: int, size: int, bins: int, at_once: int):
    """The part that a block of places adds to a block of bins: every point times every bin's root."""
    schema = pa.schema([("series_id", pa.int64()), ("idx", pa.int64()), ("re", pa.float64()), ("im", pa.float64())])

    def run(key, t):
        _, series, place, block = (k.as_py() for k in key)
        cells = {unit: t.column(c)[0].values for unit, c in ((1, "re"), (1j, "im"))}
        have = len(cells[1])
        wide = 1 << -(-max(0, have - 1).bit_length() // 2)
        parts = {}
        for unit, values in cells.items():
            if values is not None:
                parts[unit] = np.zeros((-(-have // wide), wide))
                parts[unit].reshape(-1)[:have] = values.to_numpy()
        u = np.arange(block * bins, min(n, (block + 1) * bins))
        out = np.zeros(len(u), complex)
        # a place is first + a * wide + b, and its root that of first + a * wide times that of b
        for at in range(0, len(u), at_once):
            some = u[at : at + at_once]
            low, high = roots.steps(0, 1, wide, some, n, sign), roots.steps(place * size, wide, len(parts[1]), some, n, sign)
            for unit, x in parts.items():
                sums = (x @ low.view(float)).view(complex)  # real points times both parts of the roots
                out[at : at + len(some)] += unit * np.einsum("ab,ab->b", sums, high)
        return pa.Table.from_arrays([pa.array(np.full(len(u), series)), pa.array(u), pa.array(out.real.copy()), pa.array(out.imag.copy())], schema=schema)

    return run


def dft_naive(points: DataFrame, n: int, sign: int = -1) -> DataFrame:
    """By definition, n * n products, as products of matrices: a block of places against a block of bins in a task."""
    tasks, places = _tasks(points), max(1, -(-n // NAIVE_POINTS))
    size, bins = max(1, -(-n // places)), min(NAIVE_BINS, max(NAIVE_AT_ONCE, -(-n // (4 * tasks))))
    blocks = max(1, -(-n // bins))
    at = points.where("re is not null and im is not null").select("series_id", F.pmod("idx", F.lit(max(1, n))).alias("t"), "re", "im")
    packed = at.groupBy("series_id", F.expr(f"t div {size}").alias("place")).applyInArrow(_naive_places(n, size), "series_id long, place long, re array<double>, im array<double>")
    pairs = packed.withColumn("bins", F.explode(F.sequence(F.lit(0).cast("long"), F.lit(blocks - 1).cast("long"))))
    parts = max(tasks, places * blocks)
    pairs = pairs.withColumn("part", F.pmod(F.xxhash64("series_id") % parts + F.col("place") * blocks + F.col("bins"), F.lit(parts)).cast("int")).repartitionById(parts, "part")
    sums = pairs.groupBy("part", "series_id", "place", "bins").applyInArrow(_naive_block(n, sign, size, bins, NAIVE_AT_ONCE), POINTS)
    return sums if places == 1 else sums.groupBy("series_id", "idx").agg(F.sum("re").alias("re"), F.sum("im").alias("im"))


def library_fft(points: DataFrame, n: int | None = None, sign: int = -1, scale: bool = False) -> DataFrame:
    """Each series whole in one task, by the numeric library; any length."""

    def run(key, t):
        order = np.argsort(t.column("idx").to_numpy(), kind="stable")
        idx = t.column("idx").to_numpy()[order]
        if (idx != np.arange(len(idx))).any() or n is not None and len(idx) != n:
            raise ValueError("indexes must be 0..n-1, each once")
        re, im = kernels.library(t.column("re").to_numpy()[order][None], t.column("im").to_numpy()[order][None], sign)
        by = 1 / len(idx) if scale else 1.0
        return pa.Table.from_arrays([pa.array(np.full(len(idx), key[0].as_py())), pa.array(idx), pa.array(re[0] * by), pa.array(im[0] * by)], schema=stages._POINT)

    return points.select("series_id", "idx", "re", "im").groupBy("series_id").applyInArrow(run, POINTS)


def bit_reverse(idx, m: int):
    """Column of an index of m bits with its bits reversed."""
    return F.conv(F.reverse(F.lpad(F.bin(idx), m, "0")), 2, 10).cast("long") if m else idx


def bitrev_passes(points: DataFrame, n: int, sign: int = -1) -> DataFrame:
    """Radix-2 passes that leave each sum where its inputs were, so the result needs a reordering by reversed bits."""
    m = n.bit_length() - 1
    if 1 << m != n:
        raise ValueError("n must be a power of two")
    at = points.select("series_id", F.col("idx").alias("t"), "re", "im")
    for level in range(m):
        half = n >> (level + 1)
        wide = at.select("series_id", F.expr(f"t div {half} % 2").alias("a"), F.expr(f"t div {2 * half} * {2 * half} + t % {half}").alias("base"), "re", "im", F.explode(F.array(F.lit(0), F.lit(1))).alias("v"))
        turn = F.when((F.col("a") == 1) & (F.col("v") == 1), -1.0).otherwise(1.0)
        sums = wide.groupBy("series_id", "base", "v").agg(F.sum(turn * F.col("re")).alias("re"), F.sum(turn * F.col("im")).alias("im"))
        c, s = roots.direct(F.col("base") % half, F.col("v"), 2 * half, sign)
        at = sums.select("series_id", (F.col("base") + F.lit(half) * F.col("v")).alias("t"), (F.col("re") * c - F.col("im") * s).alias("re"), (F.col("re") * s + F.col("im") * c).alias("im"))
    return at.select("series_id", bit_reverse(F.col("t"), m).alias("idx"), "re", "im")


def radix_passes(points: DataFrame, n: int, radix: int = 2, sign: int = -1) -> DataFrame:
    """The conventional method: a sweep over all points for each digit in base 2, 4 or 8."""
    return passes(points, n, kernels.radices(n, radix), sign)


def autosort_passes(points: DataFrame, n: int, sign: int = -1) -> DataFrame:
    """Self-ordering radix-2 sweeps over the whole vector."""
    return passes(points, n, [2] * (n.bit_length() - 1), sign)
