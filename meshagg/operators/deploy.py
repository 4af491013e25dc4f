"""Placements of nodes, radio links within range, and failure models."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from meshagg.functions.draws import draw

ROOT = 0


def place_nodes(keys: DataFrame, width: float, height: float, seed: str = "", root: tuple[float, float] | None = None) -> DataFrame:
    """``keys(node)`` -> ``(node, x, y)``, uniform in the rectangle by draws of the node id; node 0, the root, is at ``root`` or in the middle."""
    rx, ry = root or (width / 2, height / 2)
    keys = keys.select(F.col("node").cast("long").alias("node"))
    placed = keys.where(F.col("node") != ROOT).select("node", (draw("x" + seed, F.col("node")) * width).alias("x"), (draw("y" + seed, F.col("node")) * height).alias("y"))
    return placed.union(keys.sparkSession.range(1).select(F.lit(ROOT).cast("long"), F.lit(float(rx)), F.lit(float(ry))))


def place_from_vectors(vectors: DataFrame, side: float = 20.0, dims: tuple[int, int] = (0, 1)) -> DataFrame:
    """``(vec_id, embedding)`` -> ``(node, x, y)``: two dimensions, scaled to a square; the root sits in its middle."""
    x, y = (F.element_at("embedding", d + 1).cast("double") for d in dims)
    rows = vectors.select((F.col("vec_id") + 1).cast("long").alias("node"), x.alias("vx"), y.alias("vy"))
    ends = rows.agg(*[f(c).alias(f"{n}_{c}") for c in ("vx", "vy") for n, f in (("lo", F.min), ("hi", F.max))])
    rows = rows.join(F.broadcast(ends))  # one row
    scaled = [((F.col(c) - F.col(f"lo_{c}")) / (F.col(f"hi_{c}") - F.col(f"lo_{c}")) * side).alias(n) for c, n in (("vx", "x"), ("vy", "y"))]
    return rows.select("node", *scaled).union(vectors.sparkSession.range(1).select(F.lit(ROOT).cast("long"), F.lit(side / 2), F.lit(side / 2)))


def radio_links(nodes: DataFrame, radius: float, extra: tuple[str, ...] = ()) -> DataFrame:
    """Ordered pairs within range, ``(src, dst, dist)``. An equi-join on grid cells as wide as the range: a node meets the nine cells around its own only."""
    cell = lambda c: F.floor(F.col(c) / radius)
    own = nodes.select(*extra, F.col("node").alias("src"), F.col("x").alias("sx"), F.col("y").alias("sy"), cell("x").alias("cx"), cell("y").alias("cy"))
    near = nodes.select(*extra, F.col("node").alias("dst"), F.col("x").alias("dx"), F.col("y").alias("dy"), cell("x").alias("ox"), cell("y").alias("oy"))
    step = F.array(*[F.lit(i) for i in (-1, 0, 1)])
    near = near.withColumn("i", F.explode(step)).withColumn("j", F.explode(step)).withColumn("cx", F.col("ox") + F.col("i")).withColumn("cy", F.col("oy") + F.col("j"))
    gap = (F.col("sx") - F.col("dx")) * (F.col("sx") - F.col("dx")) + (F.col("sy") - F.col("dy")) * (F.col("sy") - F.col("dy"))
    pairs = own.join(near, [*extra, "cx", "cy"]).where((F.col("src") != F.col("dst")) & (gap <= radius * radius))
    return pairs.select(*extra, "src", "dst", F.sqrt(gap).alias("dist"))


def loss_global(p: float | Column) -> Column:
    """The same loss everywhere."""
    return p if isinstance(p, Column) else F.lit(float(p))


def inside(box: tuple[float, float, float, float] = (0, 0, 10, 10), x: str = "x", y: str = "y") -> Column:
    return F.col(x).between(float(box[0]), float(box[2])) & F.col(y).between(float(box[1]), float(box[3]))


def loss_regional(p_in: float | Column, p_out: float | Column, box: tuple[float, float, float, float] = (0, 0, 10, 10)) -> Column:
    """Loss by the sender's place: within the box, or elsewhere."""
    return F.when(inside(box), loss_global(p_in)).otherwise(loss_global(p_out))


def loss_timeline(links: DataFrame, nodes: DataFrame, schedule: DataFrame) -> DataFrame:
    """``schedule(from_epoch, to_epoch, p_in, p_out)`` -> loss of each link in each phase; the schedule is a handful of rows."""
    placed = links.join(nodes.select(F.col("node").alias("src"), "x", "y"), "src")
    return placed.join(F.broadcast(schedule)).select("src", "dst", "from_epoch", "to_epoch", loss_regional(F.col("p_in"), F.col("p_out")).alias("loss"))


def loss_by_distance(dist: str, radius: float, base: float = 0.05, far: float = 0.55, most: float = 0.6) -> Column:
    """A stand-in for measured link losses: worse towards the edge of the range."""
    share = F.col(dist) / radius
    return F.least(F.lit(most), base + far * share * share)


def loss_table(links: DataFrame, losses: DataFrame, default: float = 0.0) -> DataFrame:
    """Losses given per link; others have the default."""
    return links.join(losses.select("src", "dst", "loss"), ["src", "dst"], "left").withColumn("loss", F.coalesce("loss", F.lit(default)))
