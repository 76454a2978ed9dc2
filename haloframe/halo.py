"""Ghost cells: static widening of chunks, loading on demand, and values beyond the array's edges."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from haloframe.neighborhood import Halo
from haloframe.plans.tiling import BoxPlan, RunPlan
from haloframe.space import GridSpace

CID, GHOST = "_cid", "_ghost"


def _owners(plan: BoxPlan, halo: Halo, dims) -> list[Column]:
    """Per axis, the chunk coordinates whose widened box holds the cell."""
    out = []
    for d, c, n, lo, hi in zip(dims, plan.chunks, plan.counts, halo.lo, halo.hi):
        first = F.greatest(F.floor((F.col(d) - hi) / c), F.lit(0)).cast("long")
        last = F.least(F.floor((F.col(d) + lo) / c), F.lit(n - 1)).cast("long")
        out.append(F.sequence(first, last))
    return out


def extend(cells: DataFrame, space: GridSpace, plan: BoxPlan | RunPlan, halo: Halo) -> DataFrame:
    """``cells`` with the chunk id and a ghost flag: each cell once as core, and once per chunk that reads it as halo.

    Core rows pass through a narrow projection; only cells near a chunk's edge are multiplied.
    """
    if isinstance(plan, RunPlan):
        return _extend_run(cells, space, plan, halo)
    core = cells.withColumns({CID: plan.chunk_id(space.dims), GHOST: F.lit(False)})
    if not any(halo.lo + halo.hi) or plan.chunk_count == 1:
        return core
    owners = _owners(plan, halo, space.dims)
    near = F.lit(False)
    for o in owners:
        near = near | (F.size(o) > 1)
    ghosts = cells.where(near)
    cid = F.lit(0).cast("long")
    for a, (o, w) in enumerate(zip(owners, plan.weights())):
        ghosts = ghosts.withColumn(f"_k{a}", F.explode(o))
        cid = cid + F.col(f"_k{a}") * F.lit(w).cast("long")
    ghosts = ghosts.withColumns({CID: cid, GHOST: F.lit(True)}).where(F.col(CID) != plan.chunk_id(space.dims))
    return core.unionByName(ghosts.select(*core.columns))


def _extend_run(cells: DataFrame, space: GridSpace, plan: RunPlan, halo: Halo) -> DataFrame:
    """Runs are widened by the farthest linear reach of any offset inside the halo's box."""
    strides = space.strides(plan.order)
    back, ahead = sum(h * s for h, s in zip(halo.lo, strides)), sum(h * s for h, s in zip(halo.hi, strides))
    lin = space.linear(plan.order)
    core = cells.withColumns({CID: F.floor(lin / plan.length).cast("long"), GHOST: F.lit(False)})
    first = F.greatest(F.floor((lin - ahead) / plan.length), F.lit(0)).cast("long")
    last = F.least(F.floor((lin + back) / plan.length), F.lit(plan.chunk_count - 1)).cast("long")
    ghosts = cells.where(first < last).withColumn(CID, F.explode(F.sequence(first, last))).withColumn(GHOST, F.lit(True))
    return core.unionByName(ghosts.where(F.col(CID) != F.floor(lin / plan.length)).select(*core.columns))


def touching(spark: SparkSession, plan: BoxPlan, halo: Halo) -> DataFrame:
    """(cid, near): for each chunk, the other chunks that its widened box touches, by arithmetic on chunk ids."""
    out = spark.range(plan.chunk_count).select(F.col("id").alias("cid"))
    near = F.lit(0).cast("long")
    for a, (size, c, n, w, lo, hi) in enumerate(zip(plan.sizes, plan.chunks, plan.counts, plan.weights(), halo.lo, halo.hi)):
        k = F.floor(F.col("cid") / w).cast("long") % n
        first = F.greatest(F.floor((k * c - lo) / c), F.lit(0)).cast("long")
        last = F.least(F.floor((F.least((k + 1) * c, F.lit(size)) + (hi - 1)) / c), F.lit(n - 1)).cast("long")
        out = out.withColumn(f"_k{a}", F.explode(F.sequence(first, last)))
        near = near + F.col(f"_k{a}") * F.lit(w).cast("long")
    return out.select("cid", near.alias("near")).where("cid <> near")


def on_demand(cells: DataFrame, space: GridSpace, plan: BoxPlan, halo: Halo) -> DataFrame:
    """The comparison's policy: a chunk that needs an outside cell reads the whole neighbouring chunk.

    ``_read`` rows are all that is loaded; ghosts beyond the halo are useless to the chunk but paid for.
    """
    core = cells.withColumns({CID: plan.chunk_id(space.dims), GHOST: F.lit(False)})
    neighbours = touching(cells.sparkSession, plan, halo).select(F.col("cid").alias("reader"), F.col("near").alias("loaded"))
    ghosts = core.join(neighbours, F.col(CID) == F.col("loaded")).drop(CID, GHOST, "loaded")
    ghosts = ghosts.withColumnRenamed("reader", CID).withColumn(GHOST, F.lit(True))
    return core.unionByName(ghosts.select(*core.columns))


def source_index(t: Column, n: int, mode: str) -> Column:
    """The index inside [0, n) that stands for an index beyond it."""
    if mode == "clamp":
        return F.least(F.greatest(t, F.lit(0)), F.lit(n - 1)).cast("long")
    if mode == "periodic":
        return F.pmod(t, F.lit(n)).cast("long")
    if mode == "reflect":
        period = max(1, 2 * (n - 1))
        m = F.pmod(t, F.lit(period))
        return F.least(m, F.lit(period) - m).cast("long")
    raise ValueError(mode)


def pad(cells: DataFrame, space: GridSpace, halo: Halo, mode: str) -> DataFrame:
    """``cells`` with copies at coordinates beyond the edges, axis after axis so that corners are filled too."""
    out = cells
    for d, n, lo, hi in zip(space.dims, space.sizes, halo.lo, halo.hi):
        beyond = [*range(-lo, 0), *range(n, n + hi)]
        if beyond:
            ts = F.array(*[F.lit(t).cast("long") for t in beyond])
            mine = F.filter(ts, lambda t: source_index(t, n, mode) == F.col(d))
            copies = out.withColumn("_t", F.explode(mine)).withColumn(d, F.col("_t")).drop("_t")
            out = out.unionByName(copies.select(*out.columns))
    return out
