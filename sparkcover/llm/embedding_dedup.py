"""Embedding near-dedup: exact cosine threshold pairs by dual traversal of cover trees.

Vectors are scaled to unit length, so cosine >= c means a distance of at most sqrt(2 - 2c). The upper part of the tree is built by
Spark: a node with more than ``cell`` rows is split around a net of pivots, drawn from a bounded sample of the node
and at least the level's radius apart; radii halve from level to level. Each row goes to its nearest pivot and the node keeps the largest distance found
as covering radius, so bounds hold for all rows although pivots come from a sample. Node pairs are then traversed level by level as a DataFrame of pairs and
dropped where the pivots are farther apart than both covering radii and the threshold together. The remaining leaf pairs are
finished in tasks of bounded size, each by the same dual traversal over local nested nets.

Equal vectors of a label are one row of the tree, weighted by their number, so a vector with a third of all rows costs no more than another.
Large nodes are dealt to tasks by (node, salt), pivots with them, so a label with a third of all rows is not one task. A leaf
that cannot be split is cut into blocks of ``cell`` rows, and all block pairs are compared. Nodes that lie within the threshold with all they
cover link as a whole. Tasks return link counts and a spanning forest, never the pairs.

Edge cases: vectors that are null, empty, zero or hold null or non-finite components, and rows without label or id, link with nothing and are their own
component; vectors of different length never link; rows of a repeated id are vectors of their own, linked and counted by what each holds;
an empty table gives an empty result; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Iterator
from hashlib import blake2b

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from sparkcover.llm.components import Forest, components
from sparkcover.runtime import materialize

THRESHOLD = 0.98
CELL = 1024
PIVOTS = 48
SALT_ROWS = 4096
LEAF = 48


# -- local cover tree ------------------------------------------------------------------------------
class Node:
    __slots__ = ("rows", "radius", "kids", "centres", "radii")

    def __init__(self, rows: np.ndarray, radius: float):
        self.rows, self.radius, self.kids, self.centres, self.radii = rows, radius, [], None, None


def _distance(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(2.0 - 2.0 * (a @ b.T), 0.0))


def build(unit: np.ndarray, rows: np.ndarray, reach: float, least: float) -> Node:
    """Nested net of ``rows``: the kids of a node are at least ``reach`` apart; the first keeps the node's own centre."""
    away = _distance(unit[rows], unit[rows[:1]])[:, 0]
    node = Node(rows, float(away.max()) + 1e-9)
    while reach >= node.radius:
        reach /= 2
    if len(rows) <= LEAF or reach < least:
        return node
    left = rows
    parts = []
    while len(left):
        near = _distance(unit[left], unit[left[:1]])[:, 0] <= reach
        near[0] = True
        parts.append(left[near])
        left = left[~near]
    node.kids = [build(unit, p, reach / 2, least) for p in parts]
    node.centres = np.array([k.rows[0] for k in node.kids])
    node.radii = np.array([k.radius for k in node.kids])
    return node


def traverse(unit: np.ndarray, a: Node, b: Node, limit: float, inside: float, verify, whole) -> None:
    """Call ``verify(rows, rows, same)`` on the leaf pairs that may hold a pair within ``limit``, and ``whole`` on
    node pairs of which all pairs are closer than ``inside``."""
    stack = [(a, b)]
    while stack:
        x, y = stack.pop()
        if x is y and 2 * x.radius <= inside:
            whole(x.rows, y.rows, True)
            continue
        if not x.kids and not y.kids:
            verify(x.rows, y.rows, x is y)
            continue
        if x is y:
            d = _distance(unit[x.centres], unit[x.centres])
            reach = x.radii[:, None] + x.radii[None, :]
            near = np.triu(d <= reach + limit, 1)
            all_in = near & (d + reach <= inside)
            for p, q in zip(*np.nonzero(all_in)):
                whole(x.kids[p].rows, x.kids[q].rows, False)
            stack.extend((x.kids[p], x.kids[q]) for p, q in zip(*np.nonzero(near & ~all_in)))
            stack.extend((k, k) for k in x.kids)
            continue
        xs = (x.kids, x.centres, x.radii) if x.kids else ([x], x.rows[:1], np.array([x.radius]))
        ys = (y.kids, y.centres, y.radii) if y.kids else ([y], y.rows[:1], np.array([y.radius]))
        d, reach = _distance(unit[xs[1]], unit[ys[1]]), xs[2][:, None] + ys[2][None, :]
        all_in = d + reach <= inside
        for p, q in zip(*np.nonzero(all_in)):
            whole(xs[0][p].rows, ys[0][q].rows, False)
        stack.extend((xs[0][p], ys[0][q]) for p, q in zip(*np.nonzero((d <= reach + limit) & ~all_in)))


def links(unit: np.ndarray, weight: np.ndarray, split: int, threshold: float) -> tuple[np.ndarray, Forest]:
    """Weights linked to each row, and forest of the rows; with ``split`` only pairs across rows[:split] and rows[split:] count."""
    n, counts, forest = len(unit), np.zeros(len(unit), np.int64), Forest(len(unit))
    limit = float(np.sqrt(max(0.0, 2 - 2 * threshold)))
    out, inside = limit + 1e-7, limit - 1e-7

    def verify(p: np.ndarray, q: np.ndarray, same: bool) -> None:
        hit = unit[p] @ unit[q].T >= threshold
        if same:
            np.fill_diagonal(hit, False)
        counts[p] += hit @ weight[q]
        if not same:
            counts[q] += hit.T @ weight[p]
        i, j = np.nonzero(hit)
        forest.link(p[i], q[j])

    def whole(p: np.ndarray, q: np.ndarray, same: bool) -> None:
        counts[p] += weight[q].sum() - (weight[p] if same else 0)
        if not same:
            counts[q] += weight[p].sum()
            forest.link(q, np.repeat(p[:1], len(q)))
        forest.link(p, np.repeat(q[:1], len(p)))

    if split:
        a, b = build(unit, np.arange(split), 1.0, limit / 2), build(unit, np.arange(split, n), 1.0, limit / 2)
    else:
        a = b = build(unit, np.arange(n), 1.0, limit / 2)
    traverse(unit, a, b, out, inside, verify, whole)
    return counts, forest


# -- distributed part ------------------------------------------------------------------------------
def _unit_rows(vectors: DataFrame, vector: str, label: str, key: str) -> DataFrame:
    """(vec_id, node, digest, v) of every row: unit vectors, with the root of their label and length; all null but the id for rows that can't link."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            roots, names, out = [], [], []
            for i, r, v in zip(b.column(0).to_pylist(), b.column(1).to_pylist(), b.column(2).to_pylist()):
                x = None
                if i is not None and r is not None and v and not any(c is None for c in v):
                    x = np.array(v, np.float64)
                    top = np.abs(x).max() if np.isfinite(x).all() else 0.0
                    x = x / top if top > 0 else None
                if x is not None:
                    x = x / np.sqrt((x * x).sum()) + 0.0  # no negative zeros, so equal vectors have equal bytes
                roots.append(None if x is None else f"{r}:{len(x)}")
                names.append(None if x is None else blake2b(x.tobytes(), digest_size=16).digest())
                out.append(x)
            yield pa.RecordBatch.from_arrays([b.column(0), pa.array(roots, pa.string()), pa.array(names, pa.binary()), pa.array(out, pa.list_(pa.float64()))], names=["vec_id", "node", "digest", "v"])

    return vectors.select(F.col(key).cast("long"), F.col(label).cast("string"), F.col(vector)).mapInArrow(run, "vec_id long, node string, digest binary, v array<double>")


def _assign(reach: float):
    """Task that reads (node, salt, flag, vec_id, v, m) in order: a node's pivots, then its rows."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        at, pivots, net = None, [], None
        for b in batches:
            frame = pa.Table.from_batches([b]).to_pandas()
            for (node, salt), part in frame.groupby(["node", "salt"], sort=False):
                if (node, salt) != at:
                    at, pivots, net = (node, salt), [], None
                pivots.extend(part.v[part.flag == 0])
                rows = part[part.flag == 1]
                if not len(rows):
                    continue
                if net is None:
                    kept: list[np.ndarray] = []
                    for p in pivots:
                        if not kept or _distance(np.stack(kept), p[None, :]).min() > reach:
                            kept.append(p)
                    net = np.stack(kept)
                x = np.stack(rows.v.to_numpy())
                d = _distance(x, net)
                near = d.argmin(1)
                yield pa.RecordBatch.from_arrays([
                    pa.array(rows.vec_id.to_numpy()), pa.array([f"{node}/{k}" for k in near]), pa.array(list(x), pa.list_(pa.float64())), pa.array(rows.m.to_numpy()),
                    pa.array([node] * len(rows)), pa.array(list(net[near]), pa.list_(pa.float64())), pa.array(d[np.arange(len(x)), near])],
                    names=["vec_id", "node", "v", "m", "parent", "centre", "away"])

    return run


def near_duplicates(vectors: DataFrame, vector: str = "embedding", label: str = "label", key: str = "vec_id",
                    threshold: float = THRESHOLD, cell: int = CELL) -> DataFrame:
    """vec_id, n_links, component_id, kept of every vector."""
    unit = materialize(_unit_rows(vectors, vector, label, key), "unit")
    # a row for equal vectors; the ids are fixed by being written
    classes = unit.where("node is not null").groupBy("node", "digest").agg(F.first("v").alias("v"), F.count(F.lit(1)).alias("m"), F.min("vec_id").alias("least"))
    classes = materialize(classes.withColumn("vec_id", F.monotonically_increasing_id()), "classes")
    rows = classes.select("vec_id", "node", "v", "m")
    nodes = None  # (node, parent, centre, radius) of all levels
    done = []
    reach, level = 1.0, 0
    stuck: DataFrame | None = None
    while True:
        counts = materialize(rows.groupBy(F.col("node").alias("k")).agg(F.count(F.lit(1)).alias("n")), "counts")
        large = counts.where(F.col("n") > cell)
        if level == 12 or large.isEmpty():
            stuck = counts
            break
        done.append(materialize(rows.join(counts.where(F.col("n") <= cell), F.col("node") == F.col("k")).select("vec_id", "node", "v", "m"), "leaf"))
        big = materialize(rows.join(large, F.col("node") == F.col("k")).select(
            "vec_id", "node", "v", "m", "n", F.ceil(F.col("n") / SALT_ROWS).cast("int").alias("salts"), F.pmod(F.xxhash64(F.lit(level), "vec_id"), F.col("n")).alias("draw")), "big")
        # enough pivots for children of about half a cell, so that few and full leaves are paired
        pivots = big.where(F.col("draw") < F.least(F.lit(PIVOTS), F.ceil(2 * F.col("n") / cell) + 2)).select("node", F.explode(F.sequence(F.lit(0), F.col("salts") - 1)).alias("salt"), F.lit(0).alias("flag"), "vec_id", "v", "m")
        spread = big.select("node", F.pmod(F.xxhash64("vec_id"), F.col("salts")).cast("int").alias("salt"), F.lit(1).alias("flag"), "vec_id", "v", "m")
        # a node without a drawn pivot keeps its rows for the next level's draw
        ordered = pivots.unionByName(spread)
        lacking = large.join(pivots.select(F.col("node").alias("k")).distinct(), "k", "left_anti")
        if not lacking.isEmpty():
            ordered = ordered.join(lacking, F.col("node") == F.col("k"), "left_anti")
            done.append(big.join(lacking.select("k"), F.col("node") == F.col("k"), "left_semi").select("vec_id", "node", "v", "m"))
        sorted_rows = ordered.repartition("node", "salt").sortWithinPartitions("node", "salt", "flag", "vec_id")
        moved = materialize(sorted_rows.mapInArrow(_assign(reach), "vec_id long, node string, v array<double>, m long, parent string, centre array<double>, away double"), "moved")
        made = moved.groupBy("node").agg(F.first("parent").alias("parent"), F.first("centre").alias("centre"), (F.max("away") + 1e-9).alias("radius"))
        made = materialize(made, "nodes")
        nodes = made if nodes is None else nodes.unionByName(made)
        rows = moved.select("vec_id", "node", "v", "m")
        reach, level = reach / 2, level + 1
    # leaves above the cell size are cut into blocks
    blocks = stuck.select("k", F.ceil(F.col("n") / cell).cast("int").alias("cuts"))
    done.append(rows.join(blocks.where("cuts <= 1"), F.col("node") == F.col("k")).select("vec_id", "node", "v", "m"))
    leaves = None
    for d in done:
        leaves = d if leaves is None else leaves.unionByName(d)
    leaves = leaves.withColumn("block", F.lit(0))
    cut = rows.join(blocks.where("cuts > 1"), F.col("node") == F.col("k")).select("vec_id", "node", "v", "m", F.pmod(F.xxhash64("vec_id"), F.col("cuts")).cast("int").alias("block"))
    leaves = materialize(leaves.unionByName(cut), "leaves")
    cells = materialize(leaves.groupBy("node", "block").agg(F.count(F.lit(1)).alias("n")), "cells")
    pairs = materialize(_pairs(cells, nodes, threshold), "cell-pairs")
    sides = pairs.withColumn("pair", F.concat_ws("|", "a", "b"))
    tagged = leaves.withColumn("cell", F.concat_ws("#", "node", F.col("block").cast("string"))).select("vec_id", "cell", "v", "m")
    left = sides.select("pair", F.col("a").alias("cell"), F.lit(0).alias("side"))
    right = sides.where("a <> b").select("pair", F.col("b").alias("cell"), F.lit(1).alias("side"))
    work = tagged.join(left.unionByName(right), "cell").select("pair", "side", "vec_id", "v", "m")

    def finish(part: pd.DataFrame) -> pd.DataFrame:
        part = part.sort_values(["side", "vec_id"], kind="stable")
        ids, side = part.vec_id.to_numpy(), part.side.to_numpy()
        unit = np.stack(part.v.to_numpy())
        split = int((side == 0).sum()) if side[-1] else 0
        counts, forest = links(unit, part.m.to_numpy(), split, threshold)
        i, j = forest.edges()
        some = np.flatnonzero(counts)
        return pd.DataFrame({"vec_id": np.concatenate([ids[some], ids[i]]), "other": pd.array(np.concatenate([np.full(len(some), -1), ids[j]])), "n": np.concatenate([counts[some], np.zeros(len(i), np.int64)]), "edge": np.concatenate([np.zeros(len(some), bool), np.ones(len(i), bool)])})

    found = materialize(work.groupBy("pair").applyInPandas(finish, "vec_id long, other long, n long, edge boolean"), "found")
    totals = found.where("not edge").groupBy(F.col("vec_id").alias("id")).agg(F.sum("n").alias("others"))
    groups = materialize(components(found.where("edge").select(F.col("vec_id").alias("u"), F.col("other").alias("v"))).withColumnRenamed("node", "g"), "components")
    known = classes.select("vec_id", F.col("node").alias("root"), F.col("digest").alias("d"), "m", "least").join(groups, F.col("vec_id") == F.col("g"), "left")
    known = materialize(known.withColumn("component", F.coalesce("component", "vec_id")), "known")
    heads = known.groupBy(F.col("component").alias("c")).agg(F.min("least").alias("head"))
    known = known.join(heads, F.col("component") == F.col("c")).join(totals, F.col("vec_id") == F.col("id"), "left")
    known = known.select("root", "d", "head", (F.coalesce("others", F.lit(0)) + F.col("m") - 1).alias("n_links"))
    out = unit.select("vec_id", "node", "digest").join(known, (F.col("node") == F.col("root")) & (F.col("digest") == F.col("d")), "left")
    component = F.coalesce("head", "vec_id")
    return out.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), component.eqNullSafe(F.col("vec_id")).alias("kept"))


def _pairs(cells: DataFrame, nodes: DataFrame | None, threshold: float) -> DataFrame:
    """Pairs (a, b), a <= b, of leaf cells that may hold a link: dual traversal from the roots down."""
    limit = float(np.sqrt(max(0.0, 2 - 2 * threshold))) + 1e-7
    leaf = cells.select("node", F.concat_ws("#", "node", F.col("block").cast("string")).alias("cell"), F.split("node", "/")[0].alias("root"))
    if nodes is None:
        ends = leaf.select("node").distinct()
        frontier = ends.select(F.col("node").alias("x"), F.col("node").alias("y"))
    else:
        inner = nodes.select(F.col("parent").alias("node")).distinct()
        frontier = leaf.select(F.col("root").alias("x")).distinct().select("x", F.col("x").alias("y"))
        depth = nodes.agg(F.max(F.size(F.split("node", "/")))).first()[0] - 1
        kids = nodes.select(F.col("parent").alias("p"), F.col("node").alias("kid"), "centre", "radius")
        # a node that holds a leaf's rows is its own kid, and stands for itself
        own = leaf.select("node").distinct().join(inner, "node", "left_anti").select(F.col("node").alias("p"), F.col("node").alias("kid"))
        own = own.join(nodes.select(F.col("node").alias("kid"), "centre", "radius"), "kid", "left")
        kids = materialize(kids.unionByName(own.select("p", "kid", "centre", "radius")), "kids")
        for _ in range(depth):
            a = kids.select(F.col("p").alias("x"), F.col("kid").alias("xk"), F.col("centre").alias("xc"), F.col("radius").alias("xr"))
            b = kids.select(F.col("p").alias("y"), F.col("kid").alias("yk"), F.col("centre").alias("yc"), F.col("radius").alias("yr"))
            dot = F.aggregate(F.zip_with("xc", "yc", lambda p, q: p * q), F.lit(0.0), lambda s, z: s + z)
            away = F.sqrt(F.greatest(F.lit(0.0), 2 - 2 * dot))
            met = frontier.join(a, "x").join(b, "y").where((F.col("xk") == F.col("yk")) | F.col("xc").isNull() | F.col("yc").isNull() | (away <= F.col("xr") + F.col("yr") + limit))
            frontier = materialize(met.where("x <> y or xk <= yk").select(F.col("xk").alias("x"), F.col("yk").alias("y")).distinct(), "frontier")
    one, two = leaf.select(F.col("node").alias("x"), F.col("cell").alias("p")), leaf.select(F.col("node").alias("y"), F.col("cell").alias("q"))
    met = frontier.join(one, "x").join(two, "y")
    return met.where("x <> y or p <= q").select(F.least("p", "q").alias("a"), F.greatest("p", "q").alias("b")).distinct()
