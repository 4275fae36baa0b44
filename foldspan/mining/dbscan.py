"""Density-based clustering over a grid."""

from __future__ import annotations

from itertools import product

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from foldspan.operators.graph import components, components_of_few
from foldspan.operators.spec import SpecError
from foldspan.plans.fixpoint import cut

#: Dimensions up to which 3^d neighbour cells are worth it, and dimensions used for cells beyond.
GRID_DIMENSIONS, HIGH_CELL_DIMENSIONS = 4, 3
#: Coordinates up to which a distance is written out as an expression, and points of a cell that a task holds at once.
UNROLLED, GROUP = 8, 1024
#: Dimensions up to which clusters are found by cells without pairs, the share by which cells are smaller than they may be, and
#: cells along a dimension up to which that share outweighs the rounding of their numbers.
CELL_DIMENSIONS, SLACK, MOST_CELLS = 3, 1e-6, 1e8
#: Points up to which 'brute' compares all with all.
BRUTE_POINTS = 10_000


def _near(a: str, b: str, eps: float, d: int) -> Column:
    """Within ``eps``; short vectors are written out by coordinates, so that it compiles into the join."""
    if d > UNROLLED:
        return F.aggregate(F.zip_with(a, b, lambda x, y: (x - y) * (x - y)), F.lit(0.0), lambda s, v: s + v) <= eps * eps
    gap = F.lit(0.0)
    for i in range(d):
        step = F.get(a, F.lit(i)) - F.get(b, F.lit(i))
        gap = gap + step * step
    return gap <= eps * eps


def neighbour_pairs(points: DataFrame, eps: float, index: str = "grid") -> DataFrame:
    """``points`` (id, xs array<double>, all of one length) -> (a, b) ids within ``eps``, each with itself and both ways.

    'grid': the space is cut into cells of side eps; a point meets the points of its own and the neighbouring cells by
    an equi-join.  Above four dimensions cells use the first three coordinates only: still exact, since points within
    eps are within eps in each coordinate.  'brute' compares all (a reference for small data).
    """
    p = points.select("id", F.col("xs").cast("array<double>").alias("xs"))
    first = p.select(F.size("xs").alias("d")).first()
    if first is None:
        return p.select(F.col("id").alias("a"), F.col("id").alias("b"))
    d = first["d"]
    if index == "brute":
        other = p.select(F.col("id").alias("b"), F.col("xs").alias("ys"))
        return p.withColumnRenamed("id", "a").crossJoin(other).where(_near("xs", "ys", eps, d)).select("a", "b")
    if index != "grid":
        raise SpecError(f"no index {index!r}")
    use = d if d <= GRID_DIMENSIONS else HIGH_CELL_DIMENSIONS
    cells = p.withColumn("cell", F.array(*[F.floor(F.col("xs")[i] / eps) for i in range(use)]))
    around = F.array(*[F.array(*[F.col("cell")[i] + o for i, o in enumerate(move)]) for move in product((-1, 0, 1), repeat=use)])
    spread = cells.select(F.col("id").alias("b"), F.col("xs").alias("ys"), F.explode(around).alias("cell"))
    if d > UNROLLED:
        return _matrix_pairs(cells, spread, eps)
    return cells.withColumnRenamed("id", "a").join(spread, "cell").where(_near("xs", "ys", eps, d)).select("a", "b")


def _matrix_pairs(cells: DataFrame, spread: DataFrame, eps: float) -> DataFrame:
    """The same join for long vectors, by matrix products: the points of a cell in groups of about GROUP meet the batches
    of points around it as they stream by, so a task holds one group whatever the cell holds."""
    sizes = cells.groupBy("cell").agg(F.ceil(F.count(F.lit(1)) / GROUP).cast("int").alias("groups"))
    dealt = cells.join(sizes, "cell")
    left = dealt.select("cell", F.pmod(F.xxhash64("id"), F.col("groups")).cast("int").alias("part"), F.lit(0).alias("side"), "id", "xs")
    right = spread.join(sizes, "cell").select("cell", F.explode(F.sequence(F.lit(0), F.col("groups") - 1)).alias("part"), F.lit(1).alias("side"), F.col("b").alias("id"), F.col("ys").alias("xs"))

    def meet(batches):
        key, ids, rows, matrix = None, [], [], None
        for f in batches:
            at = list(zip(map(tuple, f["cell"].tolist()), f["part"].tolist(), f["side"].tolist(), strict=True))
            start = 0
            while start < len(at):
                end = start
                while end < len(at) and at[end] == at[start]:
                    end += 1
                part, (cell, group, side) = f.iloc[start:end], at[start]
                if (cell, group) != key:
                    key, ids, rows, matrix = (cell, group), [], [], None
                if side == 0:
                    ids += part["id"].tolist()
                    rows += part["xs"].tolist()
                elif rows:
                    matrix = np.stack(rows) if matrix is None else matrix
                    other = np.stack(part["xs"].to_numpy())
                    # Differences, not the shortcut by products, decide near the limit.
                    rough = (matrix**2).sum(axis=1)[:, None] + (other**2).sum(axis=1)[None, :] - 2 * matrix @ other.T
                    i, j = np.nonzero(rough <= eps * eps + 1e-6)
                    ok = ((matrix[i] - other[j]) ** 2).sum(axis=1) <= eps * eps
                    yield pd.DataFrame({"a": np.array(ids)[i[ok]], "b": part["id"].to_numpy()[j[ok]]})
                start = end

    kind = cells.schema["id"].dataType.simpleString()
    both = left.unionByName(right).repartition("cell", "part").sortWithinPartitions("cell", "part", "side")
    return both.mapInPandas(meet, f"a {kind}, b {kind}")


def _by_cells(points: DataFrame, eps: float, min_pts: int, d: int) -> DataFrame:
    """(xs, own, near): for each place its cluster if it is core, else the least cluster within reach or null.

    Cells are so small that all points of one are within eps, so no pairs are kept: a cell of ``min_pts`` points is core as a
    whole, and only points of lesser cells count what is around them, which is at most ``min_pts`` points a cell.  Clusters are
    components of cells; two cells are linked if any two of their core points are near.
    """
    near = lambda a, b: _near(a, b, eps, d)
    reach = int(d**0.5 / (1 - SLACK)) + 1
    moves = list(product(range(-reach, reach + 1), repeat=d))
    side = eps / d**0.5 * (1 - SLACK)
    cell = F.array(*[F.floor(F.col("xs")[i] / side) for i in range(d)])
    around = lambda to: F.explode(F.array(*[F.array(*[F.col("cell")[i] + o for i, o in enumerate(m)]) for m in to]))
    places = points.groupBy("xs").agg(F.count(F.lit(1)).alias("points"), F.min("id").alias("least")).withColumn("cell", cell)
    places = cut(places.join(places.groupBy("cell").agg(F.sum("points").alias("held")), "cell"))
    spread = places.where(F.col("held") < min_pts).select(F.col("xs").alias("ys"), around(moves).alias("cell"))
    counted = spread.join(places.select("cell", "xs", "points"), "cell").where(near("xs", "ys")).groupBy("ys").agg(F.sum("points").alias("n")).where(F.col("n") >= min_pts)
    lesser = places.join(counted.select(F.col("ys").alias("xs")), "xs", "left_semi").select("cell", "xs", "least")
    core = cut(places.where(F.col("held") >= min_pts).select("cell", "xs", "least").unionByName(lesser))

    # Cells as nodes, named by their least core point.  Most links show between the outermost points of two cells.
    ends = [F.min_by("xs", F.col("xs")[i]) for i in range(d)] + [F.max_by("xs", F.col("xs")[i]) for i in range(d)]
    box = [F.min(F.col("xs")[i]) for i in range(d)], [F.max(F.col("xs")[i]) for i in range(d)]
    nodes = cut(core.groupBy("cell").agg(F.min("least").alias("node"), F.array(*ends).alias("ends"), F.array(*box[0]).alias("low"), F.array(*box[1]).alias("high")))
    ahead = nodes.select(around([m for m in moves if m > (0,) * d]).alias("cell"), *[F.col(c).alias(f"{c}_a") for c in ("cell", "node", "ends", "low", "high")])
    apart = [F.greatest(F.col("low")[i] - F.col("high_a")[i], F.col("low_a")[i] - F.col("high")[i], F.lit(0.0)) for i in range(d)]
    met = ahead.join(nodes, "cell").where(sum((g * g for g in apart), F.lit(0.0)) <= eps * eps * (1 + SLACK))
    met = cut(met.withColumn("linked", F.exists("ends_a", lambda x: F.exists("ends", lambda y: near(x, y)))))
    alone = nodes.select(F.col("node").alias("src"), F.col("node").alias("dst"))
    links = met.where("linked").select(F.col("node_a").alias("src"), F.col("node").alias("dst")).unionByName(alone)
    label = cut(components_of_few(links))
    # Only what is not in one cluster yet is compared point by point.
    left, right = label.select(F.col("node").alias("node_a"), F.col("component").alias("c_a")), label.select("node", "component")
    open_ = cut(met.where("not linked").join(left, "node_a").join(right, "node").where("c_a <> component").select("node_a", "node", "cell_a", "cell"))
    more = _links_between(open_, core, eps, d)
    label = cut(components_of_few(more.unionByName(label.select(F.col("node").alias("src"), F.col("component").alias("dst")))))

    named = cut(core.join(nodes.select("cell", "node"), "cell").join(label, "node").select("cell", "xs", F.col("component").alias("own")))
    border = spread.join(named, "cell").where(near("xs", "ys")).groupBy("ys").agg(F.min("own").alias("near"))
    return named.select("xs", "own").join(border.withColumnRenamed("ys", "xs"), "xs", "full")


def _links_between(cells: DataFrame, core: DataFrame, eps: float, d: int) -> DataFrame:
    """``cells`` (node_a, node, cell_a, cell) -> (src, dst) of those that have two core points within eps; a task holds the points
    of one cell, and a pair is done with the first two that are near."""
    first = cells.withColumnRenamed("cell", "cell_b").withColumnRenamed("cell_a", "cell").join(core, "cell").select("node_a", "node", F.lit(0).alias("side"), "xs")
    second = cells.join(core, "cell").select("node_a", "node", F.lit(1).alias("side"), "xs")

    def meet(batches):
        key, held, found = None, [], False
        for f in batches:
            at = list(zip(f["node_a"].tolist(), f["node"].tolist(), f["side"].tolist(), strict=True))
            start = 0
            while start < len(at):
                end = start
                while end < len(at) and at[end] == at[start]:
                    end += 1
                a, b, side = at[start]
                if (a, b) != key:
                    key, held, found = (a, b), [], False
                if side == 0:
                    held.append(np.stack(f["xs"].iloc[start:end].to_numpy()))
                elif not found:
                    other = np.stack(f["xs"].iloc[start:end].to_numpy())
                    pieces = ((x[i : i + GROUP], other[j : j + GROUP]) for x in held for i in range(0, len(x), GROUP) for j in range(0, len(other), GROUP))
                    if any(_any_near(x, y, eps, d) for x, y in pieces):
                        found = True
                        yield pd.DataFrame({"src": [a], "dst": [b]})
                start = end

    kind = cells.schema["node"].dataType.simpleString()
    both = first.unionByName(second).repartition("node_a", "node").sortWithinPartitions("node_a", "node", "side")
    return both.mapInPandas(meet, f"src {kind}, dst {kind}")


def _any_near(x: np.ndarray, y: np.ndarray, eps: float, d: int) -> bool:
    gap = 0.0
    for i in range(d):
        step = x[:, i, None] - y[None, :, i]
        gap = gap + step * step
    return bool((gap <= eps * eps).any())


def _few_dimensions(points: DataFrame, eps: float) -> int | None:
    """The dimensions of ``points`` if cells are worth it and numbered exactly enough."""
    size = F.size("xs")
    far = F.max(F.array_max(F.transform("xs", F.abs)))
    got = points.agg(F.min(size).alias("d"), F.max(size).alias("e"), far.alias("far")).first()
    return got["d"] if got["d"] is not None and 0 < got["d"] == got["e"] <= CELL_DIMENSIONS and eps > 0 and got["far"] / eps < MOST_CELLS else None


def dbscan(points: DataFrame, eps: float, min_pts: int, index: str = "grid") -> DataFrame:
    """(id, kind, cluster): kind core, border or noise; a cluster's name is the least id of its core points; a border point
    that several clusters could take goes to the least; noise has cluster -1.  ``min_pts`` counts the point itself.

    Up to CELL_DIMENSIONS dimensions the grid keeps no pairs (see ``_by_cells``); a point without a place is noise.  'brute'
    compares all points with all while they are no more than BRUTE_POINTS, and gives the same rows by cells above."""
    if index == "grid" or index == "brute" and points.count() > BRUTE_POINTS:
        all_points = points.select("id", F.col("xs").cast("array<double>").alias("xs"))
        placed = all_points.where(F.forall("xs", lambda x: x.isNotNull() & (F.abs(x) < float("inf"))))
        d = _few_dimensions(placed, eps)
        if d:
            out = all_points.join(_by_cells(placed, eps, min_pts, d), "xs", "left")
            return _named(out)
    pairs = cut(neighbour_pairs(points, eps, index))
    core = cut(pairs.groupBy("a").agg(F.count(F.lit(1)).alias("n")).where(F.col("n") >= min_pts).select(F.col("a").alias("core")))
    from_core = pairs.join(core, F.col("a") == F.col("core"), "left_semi")
    links = from_core.join(core, F.col("b") == F.col("core"), "left_semi")
    label = cut(components(links.select(F.col("a").alias("src"), F.col("b").alias("dst"))))
    reach = from_core.join(label, F.col("a") == F.col("node")).groupBy("b").agg(F.min("component").alias("near"))
    own = label.select(F.col("node").alias("id"), F.col("component").alias("own"))
    out = points.select("id").join(own, "id", "left").join(reach.withColumnRenamed("b", "id"), "id", "left")
    return _named(out)


def _named(out: DataFrame) -> DataFrame:
    kind = F.when(F.col("own").isNotNull(), "core").when(F.col("near").isNotNull(), "border").otherwise("noise")
    return out.select("id", kind.alias("kind"), F.coalesce("own", "near", F.lit(-1)).alias("cluster"))
