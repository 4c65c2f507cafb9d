"""Incremental tree in the manner of the R*-tree (Beckmann, Kriegel, Schneider and Seeger, 1990).

Built one point at a time inside curve ranges of the overlay, one bounded tree per range, under a packed top.  The
result is a delta index as any other: nodes carry sums, weights and moments, and exact sums, estimates and updates
work on it.  This is the one place where nodes are grown in Python: insertion is sequential by nature.
"""

from __future__ import annotations

from functools import reduce

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from cuberange.functions.geometry import morton_key
from cuberange.operators.index import DeltaIndex, weight_of
from cuberange.spec import CubeSpec, cols

#: Points of one curve range, about; the number of ranges follows from it.
PER_TREE = 5_000
MOST_PER_TREE = 200_000
#: Numbers of nodes inside one part; a node's id is part * PART_IDS + number.
PART_IDS = 1 << 32


class Node:
    __slots__ = ("level", "lo", "hi", "kids", "total")

    def __init__(self, level: int, kids: list):
        self.level, self.kids = level, kids
        self.fit()

    def fit(self) -> None:
        d = len(self.kids[0].lo)
        self.lo = [min(k.lo[j] for k in self.kids) for j in range(d)]
        self.hi = [max(k.hi[j] for k in self.kids) for j in range(d)]
        self.total = sum(k.total for k in self.kids)


class Point:
    __slots__ = ("lo", "hi", "total")

    def __init__(self, at: tuple[int, ...], total: int):
        self.lo = self.hi = list(at)
        self.total = total


def volume(lo, hi) -> int:
    out = 1
    for a, b in zip(lo, hi):
        out *= b - a + 1
    return out


def overlap(a_lo, a_hi, b_lo, b_hi) -> int:
    out = 1
    for j in range(len(a_lo)):
        out *= max(0, min(a_hi[j], b_hi[j]) - max(a_lo[j], b_lo[j]) + 1)
    return out


def choose_subtree(node: Node, p: Point) -> Node:
    """Above data nodes the child whose overlap with its siblings grows least, higher up the one whose volume does."""
    def grown(k):
        return [min(a, b) for a, b in zip(k.lo, p.lo)], [max(a, b) for a, b in zip(k.hi, p.hi)]

    def cost(k):
        lo, hi = grown(k)
        more = volume(lo, hi) - volume(k.lo, k.hi)
        if node.level > 1:
            return more, volume(k.lo, k.hi)
        others = [s for s in node.kids if s is not k]
        return sum(overlap(lo, hi, s.lo, s.hi) - overlap(k.lo, k.hi, s.lo, s.hi) for s in others), more, volume(k.lo, k.hi)

    return min(node.kids, key=cost)


def split_node(kids: list, min_fill: float = 0.4) -> tuple[list, list]:
    """Axis with the least summed perimeter over all cuts, then the cut with the least overlap."""
    least, d = max(1, int(min_fill * len(kids))), len(kids[0].lo)

    def box(part):
        return [min(k.lo[j] for k in part) for j in range(d)], [max(k.hi[j] for k in part) for j in range(d)]

    best = None
    for j in range(d):
        ordered = sorted(kids, key=lambda k: (k.lo[j], k.hi[j]))
        cuts, rim = [], 0
        for i in range(least, len(kids) - least + 1):
            (alo, ahi), (blo, bhi) = box(ordered[:i]), box(ordered[i:])
            rim += sum(h - l + 1 for l, h in zip(alo, ahi)) + sum(h - l + 1 for l, h in zip(blo, bhi))
            cuts.append((overlap(alo, ahi, blo, bhi), volume(alo, ahi) + volume(blo, bhi), i))
        if best is None or rim < best[0]:
            best = (rim, ordered, min(cuts)[2])
    return best[1][:best[2]], best[1][best[2]:]


class RStarTree:
    def __init__(self, cap: int, min_fill: float = 0.4, reinsert: float = 0.0):
        self.cap, self.min_fill, self.reinsert = cap, min_fill, reinsert
        self.root: Node | None = None
        self.accesses = 0

    def insert(self, p: Point, again: bool = True) -> None:
        if self.root is None:
            self.root = Node(0, [p])
            return
        path = [self.root]
        while path[-1].level:
            path.append(choose_subtree(path[-1], p))
        self.accesses += len(path)
        path[-1].kids.append(p)
        spilled: list[Point] = []
        for i in range(len(path) - 1, -1, -1):
            node = path[i]
            if len(node.kids) > self.cap:
                if node.level == 0 and i and again and self.reinsert:
                    middle = [(a + b) / 2 for a, b in zip(node.lo, node.hi)]
                    node.kids.sort(key=lambda k: sum((a - m) ** 2 for a, m in zip(k.lo, middle)))
                    keep = len(node.kids) - max(1, int(self.reinsert * len(node.kids)))
                    spilled, node.kids = node.kids[keep:], node.kids[:keep]
                else:
                    one, two = split_node(node.kids, self.min_fill)
                    node.kids = one
                    twin = Node(node.level, two)
                    if i:
                        path[i - 1].kids.append(twin)
                    else:
                        node.fit()
                        self.root = Node(node.level + 1, [node, twin])
            node.fit()
        if self.root.level and self.root not in path:
            self.root.fit()
        for q in spilled:
            self.insert(q, again=False)

    def nodes(self) -> list[tuple[Node, Node | None]]:
        out, stack = [], [(self.root, None)] if self.root else []
        while stack:
            node, parent = stack.pop()
            out.append((node, parent))
            stack += [(k, node) for k in node.kids if isinstance(k, Node)]
        return out


def _keyed(overlay: DataFrame, spec: CubeSpec, parts: int) -> DataFrame:
    """Adds `_key`, the place on the curve, and `part`, the range it falls in, cut at sketched quantiles."""
    bits = max(1, max(n - 1 for n in spec.sizes).bit_length())
    keyed = overlay.select(*spec.coords, "delta", morton_key(spec.coords, bits).alias("_key"))
    cuts = keyed.agg(F.percentile_approx("_key", [k / parts for k in range(1, parts)], 10_000)).first()[0] if parts > 1 else []
    part = F.size(F.filter(F.array(*[F.lit(c).cast("long") for c in sorted(set(cuts or []))]), lambda x: x <= F.col("_key"))) if cuts else F.lit(0)
    return keyed.withColumn("part", part)


def _grown(pdf: pd.DataFrame, spec: CubeSpec, cap: int, reinsert: float) -> tuple[RStarTree, list[int]]:
    """The tree over one part's points, inserted in the order of `_key`, and the accesses of each insert."""
    if len(pdf) > MOST_PER_TREE:
        raise ValueError(f"{len(pdf)} points in one curve range: raise `parts`")
    tree, accesses = RStarTree(cap, reinsert=reinsert), []
    for row in pdf.sort_values(["_key"]).itertuples(index=False):
        before = tree.accesses
        tree.insert(Point(tuple(int(getattr(row, c)) for c in spec.coords), int(row.delta)))
        accesses.append(tree.accesses - before)
    return tree, accesses


def parts_for(overlay: DataFrame, per_tree: int = PER_TREE) -> int:
    return max(1, -(-overlay.count() // per_tree))


def rstar_build(overlay: DataFrame, spec: CubeSpec, cap: int = 9, parts: int | None = None, reinsert: float = 0.0) -> DataFrame:
    """Nodes of one tree per curve range: part, level, node_id, parent_id, lo0, hi0, .., sum_delta, n_child.  One range
    beyond MOST_PER_TREE points is an error that asks for more parts."""
    d = spec.d
    fields = ", ".join(f"{c} int" for c in [*cols("lo", d), *cols("hi", d)])

    def grow(pdf: pd.DataFrame) -> pd.DataFrame:
        listed = _grown(pdf, spec, cap, reinsert)[0].nodes()
        number = {id(n): i for i, (n, _) in enumerate(listed)}
        return pd.DataFrame([(int(pdf["part"].iloc[0]), n.level, number[id(n)], number.get(id(p), -1), *n.lo, *n.hi, n.total, len(n.kids)) for n, p in listed],
                            columns=["part", "level", "node_id", "parent_id", *cols("lo", d), *cols("hi", d), "sum_delta", "n_child"])

    return _keyed(overlay, spec, parts or parts_for(overlay)).groupBy("part").applyInPandas(
        grow, f"part int, level int, node_id long, parent_id long, {fields}, sum_delta long, n_child long")


def top_levels(parts: int, cap: int) -> int:
    """Packed levels above the parts' trees, the root included."""
    steps = 1
    while cap ** steps < parts:
        steps += 1
    return steps


def counted_accesses(overlay: DataFrame, spec: CubeSpec, cap: int = 9, parts: int | None = None, reinsert: float = 0.0) -> DataFrame:
    """c0.., place, points, accesses: nodes opened to insert each position as the place-th of its part's points, in an
    order without regard to position; the levels above the part included.  Points that are inserted again count with
    the insert that drove them out."""
    parts = parts or parts_for(overlay)
    top = top_levels(parts, cap)

    def count(pdf: pd.DataFrame) -> pd.DataFrame:
        pdf = pdf.sort_values(["_key"])
        accesses = _grown(pdf, spec, cap, reinsert)[1]
        return pdf[spec.coords].assign(place=range(len(pdf)), points=len(pdf), accesses=[a + top for a in accesses])

    mixed = _keyed(overlay, spec, parts).withColumn("_key", F.xxhash64(*spec.coords))
    return mixed.groupBy("part").applyInPandas(count, ", ".join(f"{c} int" for c in spec.coords) + ", place long, points long, accesses long")


def _pages(overlay: DataFrame, spec: CubeSpec, cap: int, parts: int, reinsert: float) -> DataFrame:
    """Every position with its page and the pages' ancestors inside the part, the page first, and their heights."""
    def grow(pdf: pd.DataFrame) -> pd.DataFrame:
        listed = _grown(pdf, spec, cap, reinsert)[0].nodes()
        first = int(pdf["part"].iloc[0]) * PART_IDS
        number = {id(n): first + i for i, (n, _) in enumerate(listed)}
        above = {id(n): p for n, p in listed}
        out = []
        for n, _ in listed:
            if n.level:
                continue
            path, at = [], n
            while at is not None:
                path.append(number[id(at)])
                at = above[id(at)]
            out += [(*p.lo, p.total, path) for p in n.kids]
        return pd.DataFrame(out, columns=[*spec.coords, "delta", "path"])

    return _keyed(overlay, spec, parts).groupBy("part").applyInPandas(
        grow, ", ".join(f"{c} int" for c in spec.coords) + ", delta long, path array<long>")


def rstar_index(overlay: DataFrame, spec: CubeSpec, cap: int = 9, parts: int | None = None, reinsert: float = 0.0,
                weighting: str = "signed") -> DeltaIndex:
    """Index over an insertion-grown tree.  Parts whose trees are lower get a chain of single children up to the
    highest one's level; above, part numbers are packed by `cap` up to one root with id 0.  The paths are kept, as the
    height and every sum are made from them."""
    d, parts = spec.d, parts or parts_for(overlay)
    paths = _pages(overlay, spec, cap, parts, reinsert).cache()
    tall = paths.agg(F.max(F.size("path"))).first()[0] or 1
    steps = top_levels(parts, cap)
    part = F.expr(f"element_at(path, 1) div {PART_IDS}")
    chain = F.concat("path", F.array_repeat(F.element_at("path", -1), F.lit(tall) - F.size("path")),
                     F.array(*[F.floor(part / cap ** k).cast("long") for k in range(1, steps + 1)]))
    entries = paths.withColumn("path", chain).withColumn("node0", F.element_at("path", 1)).withColumn(
        # Names a point; nothing is computed from it.
        "code", F.xxhash64(*spec.coords))
    depth = tall + steps
    w = weight_of(weighting)
    rows = entries.withColumn("_w", w).select("*", F.posexplode("path").alias("level", "node_id")).withColumns({
        "parent_id": F.when(F.col("level") < depth - 1, F.element_at("path", F.least(F.col("level") + 2, F.lit(depth)))).otherwise(F.lit(-1).cast("long")),
        "_child": F.when(F.col("level") > 0, F.element_at("path", F.greatest(F.col("level"), F.lit(1))))})
    aggs = [f(c).alias(f"{name}{j}") for j, c in enumerate(spec.coords) for name, f in (("lo", F.min), ("hi", F.max))]
    aggs += [F.sum("delta").cast("long").alias("sum_delta"), F.sum("_w").cast("long").alias("wsum")]
    aggs += [F.sum(F.col("_w") * F.col(c)).cast("long").alias(f"mom{j}") for j, c in enumerate(spec.coords)]
    # At most cap numbers in a set.
    aggs += [F.count("*").alias("n_entry"), F.size(F.collect_set("_child")).alias("_kids")]
    nodes = rows.groupBy("level", "node_id", "parent_id").agg(*aggs).withColumn(
        "n_child", F.when(F.col("level") == 0, F.col("n_entry")).otherwise(F.col("_kids")).cast("long")).drop("_kids")
    nodes = nodes.select("level", "node_id", *[f"{b}{j}" for j in range(d) for b in ("lo", "hi")], "sum_delta", "wsum", *cols("mom", d), "n_entry", "n_child", "parent_id")
    return DeltaIndex(spec, cap, depth, entries.select(*spec.coords, "delta", "code", "node0"), nodes, weighting)


def rstar_add_known(index: DeltaIndex, known: DataFrame) -> DeltaIndex:
    """Adds changes at known positions of a grown tree to their entries and, level by level along the parents, to every
    ancestor.  Boxes stay; weights and moments move by the difference of the positions' new and old weight."""
    spec, d = index.spec, index.spec.d
    step = known.select(*spec.coords, F.col("delta").alias("_add"))
    entries = index.entries.join(step, spec.coords, "left").withColumn("delta", F.col("delta") + F.coalesce("_add", F.lit(0))).drop("_add")
    changed = index.entries.join(step, spec.coords).withColumn("_new", F.col("delta") + F.col("_add")).withColumn(
        "_w", weight_of(index.weighting, "_new") - weight_of(index.weighting))
    sums = ["_add", "_w", *cols("_m", d)]
    up = changed.groupBy(F.col("node0").alias("node_id")).agg(
        F.sum("_add").alias("_add"), F.sum("_w").alias("_w"), *[F.sum(F.col("_w") * F.col(c)).alias(f"_m{j}") for j, c in enumerate(spec.coords)])
    levels = []
    for level in range(index.depth):
        levels.append(up.select(F.lit(level).alias("level"), "node_id", *sums))
        parents = index.nodes.where(F.col("level") == level).select("node_id", F.col("parent_id").alias("_up"))
        up = up.join(parents, "node_id").groupBy(F.col("_up").alias("node_id")).agg(*[F.sum(c).alias(c) for c in sums])
    raised = reduce(DataFrame.unionByName, levels)
    added = {"sum_delta": "_add", "wsum": "_w", **{f"mom{j}": f"_m{j}" for j in range(d)}}
    nodes = index.nodes.join(raised, ["level", "node_id"], "left").withColumns(
        {c: (F.col(c) + F.coalesce(a, F.lit(0))).cast("long") for c, a in added.items()})
    return DeltaIndex(spec, index.cap, index.depth, entries, nodes.select(*index.nodes.columns), index.weighting)


def rstar_add(index: DeltaIndex, changes: DataFrame, reinsert: float = 0.0) -> DeltaIndex:
    """Changes at any positions.  Known ones are added along their root paths.  If there are new ones, all parts are
    cut and grown again with them, so that no part outgrows its task; few new positions are better kept as a run."""
    spec = index.spec
    net = changes.groupBy(*spec.coords).agg(F.sum("delta").cast("long").alias("delta"))
    have = index.entries.select(*spec.coords)
    grown = rstar_add_known(index, net.join(have, spec.coords, "left_semi"))
    new = net.join(have, spec.coords, "left_anti")
    if new.isEmpty():
        return grown
    both = grown.entries.select(*spec.coords, "delta").unionByName(new.select(*spec.coords, "delta"))
    return rstar_index(both, spec, index.cap, reinsert=reinsert, weighting=index.weighting)
