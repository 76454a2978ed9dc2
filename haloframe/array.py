"""The array object: where its cells come from, and how a function of neighbours is applied to it."""

from __future__ import annotations

from collections.abc import Callable
from dataclasses import dataclass, replace

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from haloframe.engines import block, frames, packed
from haloframe.halo import pad
from haloframe.neighborhood import Halo, HaloOverrun, discover, discover_by_probing, shift_nodes
from haloframe.plans import cost
from haloframe.plans.tiling import BoxPlan, RunPlan, choose
from haloframe.space import GridSpace

#: Cells that one task may hold, with halo and temporaries well below an executor's share.
CHUNK_CELLS = 1 << 20


@dataclass(frozen=True)
class GridArray:
    """Cells as rows: one BIGINT column per dimension, one column per attribute; a cell occurs once at most."""

    df: DataFrame
    space: GridSpace
    attrs: tuple[str, ...]
    #: Order in which the cells are stored, ``row`` or ``column``, where it is known.
    layout: str | None = None
    #: Folder of the files that hold exactly these cells, to be evaluated in place.
    stored: str | None = None

    @staticmethod
    def from_cells(df: DataFrame, dims, attrs, sizes=None, check: bool = False) -> "GridArray":
        """Cells of a table. Sizes default to the largest coordinates found (one aggregate job).

        A cell must occur once at most; ``check`` looks (one more job). Of repeated cells, engines may take any.
        """
        dims, attrs = tuple(dims), tuple(attrs)
        if sizes is None:
            row = df.agg(*[(F.max(d) + 1).alias(d) for d in dims]).first()
            sizes = tuple(int(row[d] or 1) for d in dims)
        out = GridArray(df.select(*[F.col(d).cast("long").alias(d) for d in dims], *attrs), GridSpace(dims, tuple(sizes)), attrs)
        return out.validate() if check else out

    @staticmethod
    def from_array_column(df: DataFrame, key: str, column: str, shape: tuple[int, ...], dims, attr: str = "v", rows: int | None = None) -> "GridArray":
        """In-row arrays opened into cells; ``shape`` is how one array is laid out, in row-major order."""
        cells = df.select(F.col(key).cast("long").alias(dims[0]), F.posexplode(column).alias("_p", attr))
        inner = GridSpace(tuple(dims[1:]), tuple(shape))
        cells = cells.select(dims[0], *[c.alias(d) for c, d in zip(inner.coordinates(F.col("_p").cast("long")), dims[1:])], F.col(attr).cast("double").alias(attr))
        rows = rows or int((df.agg(F.max(key)).first()[0] or 0) + 1)
        return GridArray(cells, GridSpace(tuple(dims), (rows, *shape)), (attr,))

    @staticmethod
    def from_function(spark, sizes, value: Callable[[Column], Column], dims=None, attr: str = "v") -> "GridArray":
        """A dense array whose value is a function of the linear position."""
        dims = tuple(dims or [f"i{a + 1}" for a in range(len(sizes))])
        space = GridSpace(dims, tuple(sizes))
        df = spark.range(space.cells)
        return GridArray(df.select(*[c.alias(d) for c, d in zip(space.coordinates(F.col("id")), dims)], value(F.col("id")).cast("double").alias(attr)), space, (attr,))

    def validate(self) -> "GridArray":
        twice = self.df.groupBy(*self.space.dims).count().where("count > 1").limit(1).collect()
        if twice:
            raise ValueError(f"cell {twice[0].asDict()} occurs more than once")
        return self

    def densify(self, fill: float | None = 0.0) -> "GridArray":
        """Every cell of the extents; absent ones get ``fill``. The grid is generated by position, without a cross join."""
        grid = self.df.sparkSession.range(self.space.cells)
        grid = grid.select(*[c.alias(d) for c, d in zip(self.space.coordinates(F.col("id")), self.space.dims)])
        full = grid.join(self.df, list(self.space.dims), "left")
        types = dict(self.df.dtypes)
        values = [(F.coalesce(F.col(a), F.lit(fill).cast(types[a])) if fill is not None else F.col(a)).alias(a) for a in self.attrs]
        return replace(self, df=full.select(*self.space.dims, *values), layout=None, stored=None)

    def default_plan(self, layout: str | None = None, chunk_cells: int = CHUNK_CELLS) -> BoxPlan | RunPlan:
        tasks = self.df.sparkSession.sparkContext.defaultParallelism
        return choose(chunk_cells, tasks, self.space.sizes, layout or self.layout)

    def first_points(self, tasks: int = 64) -> list[Callable]:
        """The first cell of up to ``tasks`` partitions, as points for a trial run: its value stands for its neighbours' too."""

        def first(batches):
            for batch in batches:
                if batch.num_rows:
                    yield batch.slice(0, 1)
                    return

        rows = self.df.select(*[F.col(a).cast("double") for a in self.attrs])
        found = rows.mapInArrow(first, rows.schema).limit(tasks).collect()
        return [lambda offset, attr, r=r: r[attr] if r[attr] is not None else 0.0 for r in found]

    def apply(
        self,
        fn: Callable,
        *,
        out: str = "value",
        engine: str = "auto",
        chunks=None,
        halo=None,
        boundary="null",
        where: Column | None = None,
        box: dict[str, tuple[int, int]] | None = None,
        stride: tuple[int, ...] | None = None,
        shape: list | None = None,
        default_halo=None,
        points=None,
        symmetric: bool = False,
    ) -> "GridArray":
        """The array of ``fn`` at every cell.

        engine: ``auto``, ``map`` (one cell), ``axis`` (one axis), ``frames`` (Catalyst windows), ``block`` (NumPy) or
        ``scan`` (stored arrays in place, without a shuffle; what ``auto`` takes for them).
        chunks, halo: fixed by the user, else planned and discovered. boundary: ``null``, ``skip`` (no output where a
        neighbour lies outside), ``shrink`` (aggregates over what is there), ``clamp``, ``periodic``, ``reflect`` or
        ("constant", x). box: wanted outputs as {dim: (from, to)}; only their neighbourhoods are read. where: a
        condition on output rows. stride: keep every s-th output and renumber. shape: offsets the function may read.
        points: for functions that cannot be traced, concrete cells to try them on; ``tasks`` takes each task's first.
        symmetric: a halo as wide above as below. A stored array of known layout gets runs of its order as chunks.
        """
        rank, space = self.space.rank, self.space
        opaque_halo = Halo.width(default_halo, rank) if default_halo is not None else None
        if points is not None:
            access = discover_by_probing(fn, rank, self.attrs, self.first_points() if points == "tasks" else points)
        else:
            access = discover(fn, rank, self.attrs, out, symmetric, default=opaque_halo)
        if shape is not None and not set(access.offsets) <= set(map(tuple, shape)):
            raise HaloOverrun(f"offsets {sorted(set(access.offsets) - set(map(tuple, shape)))} are not in the declared shape")
        need = access.halo
        used = Halo.width(halo, rank) if halo is not None else need
        if access.outputs is not None and not used.covers(need):
            raise HaloOverrun(f"the function reads {need.lo}, {need.hi}; the halo given is {used.lo}, {used.hi}")
        shrink, constant = boundary == "shrink", boundary[1] if isinstance(boundary, tuple) else None
        cells = self.df
        wanted = F.lit(True)
        if box:
            for d, (a, b) in box.items():
                k = space.dims.index(d)
                wanted = wanted & (F.col(d) >= a) & (F.col(d) < b)
                cells = cells.where((F.col(d) >= a - used.lo[k]) & (F.col(d) < b + used.hi[k]))
        work, origin, layout = space, (0,) * rank, self.layout
        if constant is not None or boundary in ("clamp", "periodic", "reflect"):
            mode = "clamp" if constant is not None else boundary
            cells = pad(cells, space, used, mode)
            if constant is not None:
                outside = F.lit(False)
                for d, n in zip(space.dims, space.sizes):
                    outside = outside | (F.col(d) < 0) | (F.col(d) >= n)
                cells = cells.withColumns({a: F.when(outside, F.lit(float(constant))).otherwise(F.col(a)) for a in self.attrs})
            # work on the padded array with its origin at zero, then move back
            origin, layout = used.lo, None
            work = GridSpace(space.dims, tuple(n + a + b for n, a, b in zip(space.sizes, used.lo, used.hi)))
            cells = cells.withColumns({d: F.col(d) + a for d, a in zip(space.dims, origin)})
        tasks = cells.sparkSession.sparkContext.defaultParallelism
        single = {a for o in access.offsets for a, d in enumerate(o) if d}
        if engine == "auto":
            if access.outputs is None:
                engine = "block"
            elif access.pointwise:
                engine = "map"
            elif self.stored and chunks is None and halo is None and boundary in ("null", "skip", "shrink"):
                engine = "scan"
            else:
                # whole lines only where there are enough of them for all tasks and none is long
                lines = [n for n in work.sizes if work.cells // n >= 4 * tasks and n <= CHUNK_CELLS // 16]
                short = len(single) == 1 and rank > 1 and work.sizes[next(iter(single))] in lines
                engine = "axis" if short and chunks is None else "frames"
        if isinstance(chunks, (BoxPlan, RunPlan)):
            plan = chunks
        elif chunks is not None:
            plan = BoxPlan(work.sizes, tuple(min(c, n) for c, n in zip(chunks, work.sizes)))
        else:
            # several chunks a task, since chunks are dealt to tasks by hash
            plan = choose(CHUNK_CELLS, 4 * tasks, work.sizes, layout if engine == "frames" else None)
        names = list(access.outputs) if access.outputs is not None else ["value"]
        if engine == "map":
            result = frames.pointwise(cells, work, access, shrink)
        elif engine == "scan":
            from haloframe.sources.chunk_files import scan

            rows = box.get(space.dims[0]) if box and self.layout == "row" else None
            result = scan(self.df.sparkSession, self.stored, lambda s: dict(access.outputs), shrink=shrink, rows=rows)
        elif engine == "axis":
            result = frames.along_axis(cells, work, access, single.pop() if single else 0, shrink)
        elif engine == "frames":
            result = frames.apply(cells, work, access, plan, used, shrink)
        elif engine == "block" and isinstance(plan, BoxPlan):
            result = packed.apply(cells, work, access, plan, used, self.attrs, shrink, fn)
        elif engine == "block":
            result = block.apply(cells, work, access, plan, used, self.attrs, shrink, fn)
        else:
            raise ValueError(engine)
        if any(origin):
            result = result.withColumns({d: F.col(d) - a for d, a in zip(space.dims, origin)})
            for d, n in zip(space.dims, space.sizes):
                result = result.where((F.col(d) >= 0) & (F.col(d) < n))
        if boundary == "skip":
            for d, n, lo, hi in zip(space.dims, space.sizes, need.lo, need.hi):
                result = result.where((F.col(d) >= lo) & (F.col(d) < n - hi))
        if box:
            result = result.where(wanted)
        if where is not None:
            result = result.where(where)
        sizes = space.sizes
        if stride:
            for d, s in zip(space.dims, stride):
                result = result.where(F.col(d) % s == 0)
            result = result.withColumns({d: F.floor(F.col(d) / s).cast("long") for d, s in zip(space.dims, stride)})
            sizes = tuple(-(-n // s) for n, s in zip(sizes, stride))
        return GridArray(result.select(*space.dims, *names), GridSpace(space.dims, sizes), tuple(names))

    def apply_chain(self, fns: list[Callable], **options) -> "GridArray":
        """Several functions one after the other, fused into one exchange: expressions are composed, halos add up.

        As one expression, a null anywhere in a neighbourhood makes the result null, as the chain itself would.
        """
        nodes: dict = {}
        for k, fn in enumerate(fns):
            access = discover(fn, self.space.rank, self.attrs if k == 0 else tuple(nodes), options.get("out", "value"))
            nodes = access.outputs if k == 0 else {n: shift_nodes(x, (0,) * self.space.rank, nodes) for n, x in access.outputs.items()}
        final = nodes
        return self.apply(lambda s: dict(final), **{k: v for k, v in options.items() if k != "out"})

    def regrid(self, block_shape: tuple[int, ...], agg: str = "mean", attr: str | None = None, out: str = "value") -> "GridArray":
        """Non-overlapping blocks reduced to one cell each; block sums are combined before the shuffle."""
        attr = attr or self.attrs[0]
        keys = [F.floor(F.col(d) / b).cast("long").alias(d) for d, b in zip(self.space.dims, block_shape)]
        value = {"mean": F.sum(attr) / F.count(attr), "sum": F.sum(attr), "min": F.min(attr), "max": F.max(attr)}[agg]
        df = self.df.groupBy(*keys).agg(value.alias(out))
        return GridArray(df, GridSpace(self.space.dims, tuple(-(-n // b) for n, b in zip(self.space.sizes, block_shape))), (out,))

    def explain(self, fn: Callable, chunks=None, tasks: int | None = None) -> str:
        """What a call of ``apply`` would read: trace, halo, plan and modelled cost."""
        access = discover(fn, self.space.rank, self.attrs)
        tasks = tasks or self.df.sparkSession.sparkContext.defaultParallelism
        plan = BoxPlan(self.space.sizes, tuple(chunks)) if chunks else self.default_plan()
        lines = [f"reads {len(access.cells)} cells, halo {access.halo.lo} below and {access.halo.hi} above"]
        if isinstance(plan, BoxPlan):
            ghosts = cost.ghost_exact(self.space.sizes, plan, access.halo.lo, access.halo.hi)
            lines.append(f"{plan.chunk_count} chunks of {plan.chunks}, {ghosts} ghost cells for {self.space.cells} cells, {tasks} tasks")
        return "\n".join(lines)

