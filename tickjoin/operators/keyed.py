"""Relational forms that turn the box predicate into an equi-join on a space key and a residual test.

points: id, x, y. queries: qid and the box. Results: qid, pid. Every plan is a keyed join of
built-in expressions and no Python runs, but for `brute` and the single
quadrants of `zcurve`, which test their candidates in blocks.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from ..functions.zorder import cell, interleave
from ..model import BOX, inside, usable
from ..session import small
from . import blocks


#: Points of a tile of the curve.
CURVE_POINTS = 1 << 16
#: Points and boxes that a task of `brute` holds, and points of one of its space leaves.
TILE_POINTS, TILE_BOXES, LEAF_POINTS = 1 << 18, 1 << 17, 1 << 15


def brute_tiles(points: DataFrame, queries: DataFrame) -> tuple[DataFrame, DataFrame, int]:
    """Points and boxes with their parts, and the number of these.

    Small inputs are one part. Else a point has one space leaf and a box all leaves it meets, so a leaf's bounds
    refute all others at once; a leaf that holds more than a task can is dealt by hash.
    """
    from ..plans import partition

    p, q = usable(points), queries.select("qid", *BOX)
    n, m = p.count(), q.count()
    leaves = max(-(-n // LEAF_POINTS), 8 * points.sparkSession.sparkContext.defaultParallelism if n * m > TILE_POINTS * 64 else 1)
    split = partition.fit(p, leaves) if leaves > 1 else partition.Leaves(0, 1)
    p, q = p.withColumn("leaf", split.assign()), q.withColumn("leaf", F.explode(split.met(0.0, 0.0)))
    held = [{r.leaf: r["count"] for r in df.groupBy("leaf").count().collect()} for df in (p, q)]
    down, across = ([max(1, -(-h.get(k, 0) // most)) for k in range(leaves)] for h, most in zip(held, (TILE_POINTS, TILE_BOXES), strict=True))
    start = [0]
    for d, a in zip(down, across, strict=True):
        start.append(start[-1] + d * a)
    of = lambda v: F.element_at(F.array(*map(F.lit, v)), F.col("leaf") + 1)
    own = lambda n, *c: F.pmod(F.xxhash64(*c), n)
    p = p.withColumn("part", F.explode(F.transform(F.sequence(F.lit(0), of(across) - 1), lambda i: of(start) + own(of(down), "id", "x", "y") * of(across) + i)))
    q = q.withColumn("part", F.explode(F.transform(F.sequence(F.lit(0), of(down) - 1), lambda i: of(start) + i * of(across) + own(of(across), *BOX, "qid"))))
    return p, q, start[-1]


def brute(points: DataFrame, queries: DataFrame) -> DataFrame:
    """Every pair of a part is tested in numpy blocks: without an index or an order, for any boxes, and as the oracle of tests."""
    p, q, parts = brute_tiles(points, queries)
    return blocks.met([blocks.point_rows(p, "part"), blocks.box_rows(q, "part")], blocks.all_pairs, parts)


def extent(queries: DataFrame) -> tuple[float, float]:
    """Largest box width and height."""
    w, t = queries.agg(F.max(F.col("xhi") - F.col("xlo")), F.max(F.col("yhi") - F.col("ylo"))).first()
    return w or 0.0, t or 0.0


def _floor(c, by: float):
    return F.floor(F.col(c) / F.lit(float(by))).cast("long")


def _cells(queries: DataFrame, by_x: float, by_y: float) -> DataFrame:
    """One row for each cell a box meets."""
    return (
        queries.withColumn("cx", F.explode(F.sequence(_floor("xlo", by_x), _floor("xhi", by_x))))
        .withColumn("cy", F.explode(F.sequence(_floor("ylo", by_y), _floor("yhi", by_y))))
    )


def uniform_grid(points: DataFrame, queries: DataFrame, *, cell_side: float | None = None, per_cell: float = 296, density: float | None = None, salt: int = 1) -> DataFrame:
    """Cells of one side; `cell_side`, or the side that holds `per_cell` points at the density, at least the box.

    salt > 1 spreads each cell's points over that many keys (and repeats the boxes), for hot cells.
    """
    if cell_side is None:
        cell_side = max(*extent(queries), (per_cell / density) ** 0.5 if density else 0.0) or 1.0
    p = usable(points).select(F.col("id").alias("pid"), "x", "y", _floor("x", cell_side).alias("cx"), _floor("y", cell_side).alias("cy"))
    q = _cells(queries, cell_side, cell_side)
    on = ["cx", "cy"]
    if salt > 1:
        p = p.withColumn("s", F.pmod(F.xxhash64("pid"), F.lit(salt)).cast("int"))
        q = q.withColumn("s", F.explode(F.sequence(F.lit(0), F.lit(salt - 1))))
        on.append("s")
    return p.join(q, on).where(inside()).select("qid", "pid")


#: Ids of a row of `classes`, and points of a partition of `grid_classes`.
CLASS_IDS, CLASS_POINTS = 1024, 1 << 15


def classes(rows: DataFrame, key: str, at: tuple[str, ...], name: str) -> DataFrame:
    """Rows of equal columns `at` as one row with the array of their keys, or as several where they are many; null keys stay."""
    # Dealt by a hash, so that the aggregate needs no second exchange; classes that share one share only their numbering.
    w = Window.partitionBy("deal").orderBy(key)
    numbered = rows.select(key, *at, F.xxhash64(*at).alias("deal")).withColumn("chunk", F.floor((F.row_number().over(w) - 1) / CLASS_IDS))
    null = F.array_repeat(F.lit(None).cast("long"), (F.count(F.lit(1)) - F.count(key)).cast("int"))
    return numbered.groupBy("deal", *at, "chunk").agg(F.concat(F.collect_list(key), null).alias(name)).drop("deal", "chunk")


def grid_classes(points: DataFrame, queries: DataFrame, *, wide: float, tall: float) -> DataFrame:
    """Cells of the given sides for inputs with many equal positions.

    Equal points meet equal boxes as one row each, tested once, and their pairs come last, in runs that
    a writer packs well. Partitions follow the counted points, as the bytes joined say little about the pairs.
    """
    own = usable(points)
    parts = max(points.sparkSession.sparkContext.defaultParallelism, -(-own.count() // CLASS_POINTS))
    p = classes(own.select("id", "x", "y"), "id", ("x", "y"), "pids").select("pids", "x", "y", _floor("x", wide).alias("cx"), _floor("y", tall).alias("cy"))
    q = _cells(classes(queries.select("qid", *BOX), "qid", BOX, "qids"), wide, tall)
    j = p.repartition(parts, "cx", "cy").join(q.repartition(parts, "cx", "cy"), ["cx", "cy"]).where(inside())
    return j.select(F.explode("qids").alias("qid"), "pids").select("qid", F.explode("pids").alias("pid"))


def sorted_scan(points: DataFrame, queries: DataFrame, *, axis: str = "x") -> DataFrame:
    """Buckets along one axis, as wide as the widest box, so a box meets two or three of them."""
    width = extent(queries)[0 if axis == "x" else 1] or 1.0
    p = usable(points).select(F.col("id").alias("pid"), "x", "y", _floor(axis, width).alias("k"))
    q = queries.withColumn("k", F.explode(F.sequence(_floor(axis + "lo", width), _floor(axis + "hi", width))))
    return p.join(q, "k").where(inside()).select("qid", "pid")


def zcurve(points: DataFrame, queries: DataFrame, *, space: tuple[float, float, float], bits: int = 12, split: str = "full", levels: int = 3) -> DataFrame:
    """Prefix join on interleaved keys. space: (x low, y low, side) of the square that holds the points.

    A box becomes quadrants: from the level whose cells are about as wide as the box, quadrants
    inside the box are kept, others split, for `levels` levels (`full`) or two (`capped`);
    `single` takes the one quadrant that encloses the box. Points carry their prefix at each
    level in use.
    """
    x0, y0, side = space
    z = interleave(cell(F.col("x"), x0, side, bits), cell(F.col("y"), y0, side, bits))
    p = usable(points).select(F.col("id").alias("pid"), "x", "y", z.alias("z"))
    low = [cell(F.col(c), o, side, bits) for c, o in (("xlo", x0), ("ylo", y0))]
    high = [cell(F.col(c), o, side, bits) for c, o in (("xhi", x0), ("yhi", y0))]
    q = queries.select("qid", "xlo", "xhi", "ylo", "yhi", *[e.alias(n) for e, n in zip((*low, *high), ("ax", "ay", "bx", "by"), strict=True)])
    if split == "single":
        differ = F.col("ax").bitwiseXOR(F.col("bx")).bitwiseOR(F.col("ay").bitwiseXOR(F.col("by")))
        q = q.withColumn("down", F.length(F.bin(differ)).cast("int") * (differ > 0).cast("int"))
        return _single(p, q.withColumn("prefix", interleave(F.expr("shiftright(ax, down)"), F.expr("shiftright(ay, down)"))), bits)
    widest = max(*extent(queries), side / (1 << bits))
    top = min(bits, max(0, int((side / widest)).bit_length() - 1))
    last = min(bits, top + (levels if split == "full" else 2) - 1)
    todo, parts = None, []
    for level in range(top, last + 1):
        d = bits - level
        if todo is None:
            todo = q.withColumn("qx", F.explode(F.sequence(F.shiftright("ax", d), F.shiftright("bx", d)))).withColumn("qy", F.explode(F.sequence(F.shiftright("ay", d), F.shiftright("by", d))))
        else:
            kids = todo.withColumn("kid", F.explode(F.array(*[F.lit(i) for i in range(4)])))
            todo = kids.withColumn("qx", F.col("qx") * 2 + F.col("kid") % 2).withColumn("qy", F.col("qy") * 2 + F.floor(F.col("kid") / 2)).drop("kid")
            todo = todo.where((F.col("qx") >= F.shiftright("ax", d)) & (F.col("qx") <= F.shiftright("bx", d)) & (F.col("qy") >= F.shiftright("ay", d)) & (F.col("qy") <= F.shiftright("by", d)))
        inner = (F.shiftleft("qx", d) >= F.col("ax")) & (F.shiftleft(F.col("qx") + 1, d) - 1 <= F.col("bx")) & (F.shiftleft("qy", d) >= F.col("ay")) & (F.shiftleft(F.col("qy") + 1, d) - 1 <= F.col("by"))
        done = todo if level == last else todo.where(inner)
        parts.append(done.withColumn("level", F.lit(level)).withColumn("prefix", interleave(F.col("qx"), F.col("qy"))))
        todo = todo.where(~inner)
    q = parts[0]
    for more in parts[1:]:
        q = q.unionByName(more)
    used = range(top, last + 1)
    keys = F.array(*[F.struct(F.lit(v).alias("level"), F.shiftright("z", 2 * (bits - v)).alias("prefix")) for v in used])
    p = p.select("pid", "x", "y", F.explode(keys).alias("k")).select("pid", "x", "y", "k.level", "k.prefix")
    return p.join(q.select("qid", "xlo", "xhi", "ylo", "yhi", "level", "prefix"), ["level", "prefix"]).where(inside()).select("qid", "pid")


def _single(p: DataFrame, q: DataFrame, bits: int) -> DataFrame:
    """Boxes with their quadrant (prefix, down) against every point of it, in tiles of the curve.

    A coarse quadrant has so many candidates that they are not made rows: its boxes go to the tiles it spans, and
    points to one tile each; tiles with many points are dealt over several tasks.
    """
    n = p.count()
    level = 0
    while level < bits and 4**level * CURVE_POINTS < n:
        level += 1
    shift = 2 * (bits - level)
    p = p.withColumn("tile", F.shiftright("z", shift))
    some = p.groupBy("tile").agg(F.ceil(F.count(F.lit(1)) / CURVE_POINTS).alias("pieces"))
    some = small(some, 4**level)
    low = F.expr("shiftleft(prefix, 2 * down)")
    q = q.withColumn("k", low).withColumn("tile", F.explode(F.sequence(F.shiftright(low, shift), F.shiftright(low + F.expr("shiftleft(1L, 2 * down)") - 1, shift))))
    q = q.join(some, "tile").withColumn("part", F.explode(F.transform(F.sequence(F.lit(0).cast("long"), F.col("pieces") - 1), lambda i: F.shiftleft("tile", 31) + i)))
    p = p.join(some, "tile").withColumn("part", F.shiftleft("tile", 31) + F.pmod(F.xxhash64("pid", "x", "y"), F.col("pieces")))
    tasks = max(p.sparkSession.sparkContext.defaultParallelism, -(-n // CURVE_POINTS))
    return blocks.met([blocks.point_rows(p, "part", "pid", k="z"), blocks.box_rows(q, "part", j="down", k="k")], blocks.curve, tasks)


def tile_sides(points_count: int, area_side: float, per_part: float = 25, tiles_per_part: int = 1) -> float:
    """Side of a tile for `per_part` points a partition, each of `tiles_per_part` tiles."""
    return area_side / max(1.0, (points_count / per_part * tiles_per_part) ** 0.5)


def tile_merge(points: DataFrame, queries: DataFrame, *, tile: float, tiles_per_row: int, parts: int | None = None) -> DataFrame:
    """Tiles of one grid for both sides, dealt to `parts` partitions round robin (None: a tile is a partition).

    A box goes once to each partition that one of its tiles falls into; a point lies in one tile.
    """
    number = F.col("cx") * tiles_per_row + F.col("cy")
    part = F.pmod(number, F.lit(parts)) if parts else number
    p = usable(points).select(F.col("id").alias("pid"), "x", "y", _floor("x", tile).alias("cx"), _floor("y", tile).alias("cy")).select("pid", "x", "y", part.alias("part"))
    q = _cells(queries, tile, tile).select("qid", "xlo", "xhi", "ylo", "yhi", part.alias("part")).dropDuplicates(["qid", "part"])
    return p.join(q, "part").where(inside()).select("qid", "pid")


def striped(points: DataFrame, queries: DataFrame, *, strips: int = 128) -> DataFrame:
    """Relational twin of the striped sweep: strips across y, within each strip buckets along x."""
    low, high = points.agg(F.min("y"), F.max("y")).first()
    width = ((high or 0.0) - (low or 0.0)) / strips or 1.0
    across = extent(queries)[0] or 1.0
    strip = lambda c: F.floor((F.col(c) - F.lit(low or 0.0)) / width).cast("long")
    p = usable(points).select(F.col("id").alias("pid"), "x", "y", strip("y").alias("s"), _floor("x", across).alias("k"))
    q = queries.withColumn("s", F.explode(F.sequence(strip("ylo"), strip("yhi")))).withColumn("k", F.explode(F.sequence(_floor("xlo", across), _floor("xhi", across))))
    return p.join(q, ["s", "k"]).where(inside()).select("qid", "pid")


def boxes_meet(a: DataFrame, b: DataFrame, side: float) -> DataFrame:
    """Pairs of boxes that meet: a has akey and abox columns (axlo ..), b has the plain ones.

    Both sides go to the cells they meet; a pair is reported only in the cell of the lower
    corner of its intersection, so no pair comes twice.
    """
    ac = a.withColumn("cx", F.explode(F.sequence(_floor("axlo", side), _floor("axhi", side)))).withColumn("cy", F.explode(F.sequence(_floor("aylo", side), _floor("ayhi", side))))
    j = ac.join(_cells(b, side, side), ["cx", "cy"])
    meet = (F.col("axlo") <= F.col("xhi")) & (F.col("axhi") >= F.col("xlo")) & (F.col("aylo") <= F.col("yhi")) & (F.col("ayhi") >= F.col("ylo"))
    corner = (F.floor(F.greatest("axlo", "xlo") / side) == F.col("cx")) & (F.floor(F.greatest("aylo", "ylo") / side) == F.col("cy"))
    return j.where(meet & corner).drop("cx", "cy")
