"""Embedding near-duplicates: exact threshold pairs by dual traversal of cover trees.

Vectors are compared within a label, by cosine; on unit vectors a cosine of at
least ``c`` is a distance of at most ``tau = sqrt(2 - 2c)``.  Equal vectors are
folded into one node first.  The tree's upper levels are distributed: a label
with more than ``BLOCK`` nodes is split among centres drawn from a bounded
sample, its cells again while they are large, each level meant to halve the
radius.  Covering radii are exact.  Two cells go on as a pair unless their centres
are further apart than both radii and ``tau``; a cell, or a pair of cells, that
lies within ``tau`` as a whole links as a whole and isn't compared.  Each other
pair is a unit of work (cells still over ``BLOCK`` are dealt out in blocks): a
cover tree is built on either side (nested levels, radii halving) and both are
walked down together under the same two rules; single vectors are compared in
double precision.  A unit gives a link count per vector and one edge per linked
vector, never all pairs.

Defined cases: null or zero vectors, vectors with null or non-finite components
and rows with a null label or id link with nothing (n_links 0, component_id the
own id, kept true); vectors of different length never link; an empty table gives
an empty result; other columns are ignored; a repeated row counts as a vector of
its own, and so do rows that share an id but not the vector or label: each has
the links of its own vector.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from ..plans.lineage import materialise
from .common import attach, components, table

MIN_COSINE = 0.93
#: Nodes of one side of a unit of work.
BLOCK = 8192
#: Vectors that one level of the distributed part draws its centres from; cells and levels it may have.
SAMPLE, MAX_CELLS, LEVELS = 16_384, 1024, 6
LEAF = 24
#: Slack for rounding, in single precision, when nodes are dropped or taken as a whole.
SLACK = 1e-4
_AT_ONCE = 1 << 21


def distances(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(0.0, 2.0 - 2.0 * (a @ b.T)))


def least_dot(distance):
    """The inner product of unit vectors at a distance."""
    return 1.0 - np.minimum(distance, 2.0) ** 2 / 2


def net(x: np.ndarray, points: np.ndarray, radius: float) -> list[np.ndarray]:
    """Split points among centres more than ``radius`` apart that cover them within it.

    Each part begins with its centre; the first point stays one, which nests the levels.
    """
    near_enough = least_dot(radius)
    owner = np.full(len(points), -1)
    free, n = np.arange(len(points)), 0
    while len(free):
        batch = free[:256]
        near = x[points[batch]] @ x[points[batch]].T >= near_enough
        taken, chosen = np.zeros(len(batch), bool), []
        for i in range(len(batch)):
            if not taken[i]:
                chosen.append(i)
                taken |= near[i]
        to = x[points[free]] @ x[points[batch[chosen]]].T
        best = to.argmax(1)
        covered = to[np.arange(len(free)), best] >= near_enough
        best[chosen], covered[chosen] = np.arange(len(chosen)), True
        owner[free[covered]] = n + best[covered]
        # a centre is the first of its part: centres are met before what they cover
        free, n = free[~covered], n + len(chosen)
    order = np.argsort(owner, kind="stable")
    return np.split(points[order], np.flatnonzero(np.diff(owner[order])) + 1)


class Node:
    """Points within ``radius`` of the first of them; ``parts``: child nodes, ``singles``: children of one point."""

    __slots__ = ("points", "radius", "parts", "singles")

    def __init__(self, x: np.ndarray, points: np.ndarray, tau: float, level: float = 4.0):
        self.points, self.parts, self.singles = points, [], points[:0]
        self.radius = float(distances(x[points[:1]], x[points]).max()) if len(points) > 1 else 0.0
        while len(points) > LEAF and 2 * self.radius > tau - SLACK:
            level /= 2
            if level < self.radius:
                parts = net(x, points, level)
                if len(parts) > 1:
                    self.singles = np.array([p[0] for p in parts if len(p) == 1], points.dtype)
                    self.parts = [Node(x, p, tau, level) for p in parts if len(p) > 1]
                    break

    @property
    def leaf(self) -> bool:
        return not self.parts and not len(self.singles)


class Links:
    """Union-find and link counts over the vectors of a unit."""

    def __init__(self, x: np.ndarray, w: np.ndarray, tau: float, cosine: float):
        self.exact, self.x, self.w, self.tau, self.cosine = x, x.astype(np.float32), w, tau, cosine
        self.parent = np.arange(len(x))
        self.count = np.zeros(len(x), np.int64)

    def roots(self, points: np.ndarray) -> np.ndarray:
        at = self.parent[points]
        while True:
            up = self.parent[at]
            if (up == at).all():
                return at
            at = up

    def join(self, points: np.ndarray) -> None:
        """All of these are one component."""
        roots = self.roots(points)
        low = roots.min()
        self.parent[roots] = low
        self.parent[points] = low

    def all_of(self, a: np.ndarray, b: np.ndarray | None) -> None:
        """Every vector of ``a`` links with every one of ``b`` (None: among themselves)."""
        if b is None:
            self.count[a] += self.w[a].sum() - self.w[a]
            self.join(a)
        else:
            self.count[a] += self.w[b].sum()
            self.count[b] += self.w[a].sum()
            self.join(np.concatenate([a, b]))

    def compare(self, a: np.ndarray, b: np.ndarray | None) -> None:
        """Exact comparison of two sets of points."""
        right = a if b is None else b
        step = max(1, _AT_ONCE // len(right))
        for s in range(0, len(a), step):
            part = a[s : s + step]
            hit = self.exact[part] @ self.exact[right].T >= self.cosine
            if b is None:
                hit[np.arange(len(part)), np.arange(s, s + len(part))] = False
            rows = np.flatnonzero(hit.any(1))
            if not len(rows):
                continue
            self.count[part] += hit @ self.w[right]
            if b is not None:
                self.count[right] += self.w[part] @ hit
            for i in rows:
                self.join(np.append(right[hit[i]], part[i]))

    def walk(self, a: Node, b: Node) -> None:
        """All links between the points of two nodes, of one node when they are the same."""
        stack: list[tuple[Node, Node | np.ndarray]] = [(a, b)]
        while stack:
            a, b = stack.pop()
            if a is b:
                if 2 * a.radius <= self.tau - SLACK:
                    self.all_of(a.points, None)
                elif a.leaf:
                    self.compare(a.points, None)
                else:
                    stack += [(c, c) for c in a.parts]
                    self.meet(a.parts, a.parts, stack)
                    self.meet(a.parts, a.singles, stack)
                    self.singly(a.singles, a.singles)
            elif isinstance(b, np.ndarray):  # single points
                if a.leaf:
                    self.compare(a.points, b)
                else:
                    self.meet(a.parts, b, stack)
                    self.singly(a.singles, b)
            elif a.leaf and b.leaf:
                self.compare(a.points, b.points)
            else:
                if a.leaf or (not b.leaf and b.radius > a.radius):
                    a, b = b, a
                self.meet(a.parts, [b], stack)
                self.meet([b], a.singles, stack)

    def meet(self, left: list[Node], right: list[Node] | np.ndarray, stack: list) -> None:
        """Nodes against nodes or single points: dropped, linked as a whole, or put on the stack."""
        if not len(left) or not len(right):
            return
        nodes = isinstance(right, list)
        ca, ra = np.array([n.points[0] for n in left]), np.array([n.radius for n in left])
        cb, rb = (np.array([n.points[0] for n in right]), np.array([n.radius for n in right])) if nodes else (right, np.zeros(1))
        step = max(1, _AT_ONCE // len(cb))
        for s in range(0, len(ca), step):
            dot = self.x[ca[s : s + step]] @ self.x[cb].T
            reach = ra[s : s + step, None] + rb[None]
            i, j = np.nonzero(dot >= least_dot(reach + self.tau + SLACK).astype(np.float32))
            apart = np.sqrt(np.maximum(0.0, 2.0 - 2.0 * dot[i, j]))
            whole = apart + np.broadcast_to(reach, dot.shape)[i, j] <= self.tau - SLACK
            i += s
            if not nodes:
                for k in np.unique(i):
                    own = i == k
                    for points, all_in in ((right[j[own & whole]], True), (right[j[own & ~whole]], False)):
                        if len(points) and all_in:
                            self.all_of(left[k].points, points)
                        elif len(points):
                            stack.append((left[k], points))
                continue
            for p, q, all_in in zip(i.tolist(), j.tolist(), whole.tolist()):
                if left is right and p >= q:
                    continue
                if all_in:
                    self.all_of(left[p].points, right[q].points)
                else:
                    stack.append((left[p], right[q]))

    def singly(self, a: np.ndarray, b: np.ndarray) -> None:
        """Single points against single points; those near enough in single precision are compared exactly."""
        least = np.float32(self.cosine - SLACK)
        step = max(1, _AT_ONCE // max(1, len(b)))
        for s in range(0, len(a) if len(b) else 0, step):
            i, j = np.nonzero(self.x[a[s : s + step]] @ self.x[b].T >= least)
            if a is b:
                i, j = i[i + s < j], j[i + s < j]
            i, j = a[i + s], b[j]
            ok = np.einsum("nd,nd->n", self.exact[i], self.exact[j]) >= self.cosine
            i, j = i[ok], j[ok]
            np.add.at(self.count, i, self.w[j])
            np.add.at(self.count, j, self.w[i])
            for p, q in zip(i.tolist(), j.tolist()):
                if self.parent[p] != self.parent[q]:
                    self.join(np.array([p, q]))


def links_within(x: np.ndarray, w: np.ndarray, side: np.ndarray, cosine: float) -> tuple[np.ndarray, np.ndarray]:
    """(links per vector, root per vector): among all when one side is there, else across the sides only."""
    tau = float(np.sqrt(max(0.0, 2 - 2 * cosine)))
    found = Links(x, w, tau, cosine)
    trees = [Node(found.x, p, tau) for p in (np.flatnonzero(side == 0), np.flatnonzero(side == 1)) if len(p)]
    found.walk(trees[0], trees[-1])
    return found.count, found.roots(np.arange(len(x)))


def unit(values: np.ndarray) -> np.ndarray:
    x = values.astype(np.float64)
    return x / np.linalg.norm(x, axis=1, keepdims=True)


def _usable(vector):
    finite = lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) != float("inf"))
    return F.coalesce(F.forall(vector, finite) & F.exists(vector, lambda v: v != 0), F.lit(False))


PLACED = "node long, mult long, part string, vector array<float>, cell int, away double"


def _placer(shared):
    """Rows of the cells in the model go to the nearest of the cell's centres."""

    def place(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for b in batches:
            cell, away = b.column(4).to_numpy(zero_copy_only=False).copy(), b.column(5).to_numpy(zero_copy_only=False).copy()
            start, flat = b.column(3).offsets.to_numpy(), b.column(3).values.to_numpy(zero_copy_only=False)
            part = b.column(2).dictionary_encode()
            code, names = part.indices.to_numpy(zero_copy_only=False), part.dictionary.to_pylist()
            keys = np.stack([code, cell])
            for c, k in {(int(c), int(k)) for c, k in keys.T}:
                model = shared.value.get((names[c], k))
                if model is None:
                    continue
                ids, centres = model
                at = np.flatnonzero((code == c) & (keys[1] == k))
                x = unit(flat[start[at][:, None] + np.arange(centres.shape[1])])
                d = distances(x, centres)
                best = d.argmin(1)
                cell[at], away[at] = ids[best], d[np.arange(len(at)), best]
            yield pa.RecordBatch.from_arrays([*b.columns[:4], pa.array(cell, pa.int32()), pa.array(away)], b.schema.names)

    return place


def upper_levels(distinct: DataFrame, tau: float, block: int) -> tuple[DataFrame, dict[str, dict[int, np.ndarray]]]:
    """Rows with their cell of the distributed levels, and the centres of the cells of split parts."""
    spark = distinct.sparkSession
    placed = distinct.select("*", F.lit(0).cast("int").alias("cell"), F.lit(2.0).alias("away"))
    centres: dict[str, dict[int, np.ndarray]] = {}
    cells = 0
    for _ in range(LEVELS):
        sizes = placed.groupBy("part", "cell").agg(F.count("*").alias("n"), F.max("away").alias("radius"))
        large = sizes.where((F.col("n") > block) & (2 * F.col("radius") > tau - SLACK)).orderBy(F.desc("n"), "part", "cell")
        large = [r.asDict() for r in large.limit(MAX_CELLS // 4).collect()]
        if not large or cells >= MAX_CELLS:
            break
        each = SAMPLE // len(large)
        asked = spark.createDataFrame([(r["part"], r["cell"], int((1 << 30) * min(1.0, each / r["n"]))) for r in large], "part string, cell int, share int")
        drawn = placed.join(F.broadcast(asked), ["part", "cell"]).where(F.pmod(F.xxhash64("node"), F.lit(1 << 30)) <= F.col("share"))
        got: dict[tuple[str, int], list] = {}
        for r in drawn.select("part", "cell", "vector").limit(2 * SAMPLE).collect():
            got.setdefault((r["part"], r["cell"]), []).append(r["vector"])
        model = {}
        for r in large:
            key = (r["part"], r["cell"])
            own = centres.setdefault(r["part"], {})
            want = min(MAX_CELLS - cells, 64, -(-2 * r["n"] // block))
            if want < 2 or key not in got:
                continue
            x = unit(np.array(sorted(got[key])))
            if r["cell"] in own:  # nested: the cell's centre stays one
                x = np.concatenate([own[r["cell"]][None], x])
            chosen, gap = [0], distances(x, x[:1])[:, 0]
            while len(chosen) < want and gap.max() > SLACK:  # furthest first
                chosen.append(int(gap.argmax()))
                gap = np.minimum(gap, distances(x, x[chosen[-1:]])[:, 0])
            if len(chosen) < 2:
                continue
            ids = cells + 1 + np.arange(len(chosen))
            cells += len(chosen)
            own.pop(r["cell"], None)
            own.update(zip(ids.tolist(), x[chosen]))
            model[key] = (ids, x[chosen])
        if not model:
            break
        placed = materialise(placed.mapInArrow(_placer(spark.sparkContext.broadcast(model)), PLACED))
    return placed, {p: c for p, c in centres.items() if c}


def near_pairs(distinct: DataFrame, cosine: float = MIN_COSINE, block: int = BLOCK) -> tuple[DataFrame, DataFrame]:
    """``distinct(node, mult, part, vector)`` -> (link counts ``(node, n)``, edges ``(a, b)``)."""
    spark = distinct.sparkSession
    tau = float(np.sqrt(2 - 2 * cosine))
    placed, centres = upper_levels(distinct, tau, block)
    cells = placed.groupBy("part", "cell").agg(F.count("*").alias("n"), F.max("away").alias("radius"), F.sum("mult").alias("weight"), F.min("node").alias("first"))
    cells = cells.withColumn("blocks", F.ceil(F.col("n") / block).cast("int")).withColumn("whole", 2 * F.col("radius") <= tau - SLACK)
    cells = materialise(cells)
    near, joined = [], []  # pairs of cells of one part: to be compared, linked as a whole
    held: dict[str, list] = {}
    for r in cells.where("cell > 0").select("part", "cell", "radius").collect():  # MAX_CELLS rows at most
        held.setdefault(r["part"], []).append((r["cell"], r["radius"]))
    for part, rows in held.items():
        ids, radius = np.array([c for c, _ in sorted(rows)]), np.array([v for _, v in sorted(rows)])
        c = np.stack([centres[part][i] for i in ids.tolist()])
        d, reach = distances(c, c), radius[:, None] + radius[None]
        i, j = np.nonzero(np.triu(d <= reach + tau + SLACK, 1))
        all_in = (d + reach <= tau - SLACK)[i, j].tolist()
        for p, q, whole in zip(ids[i].tolist(), ids[j].tolist(), all_in):
            (joined if whole else near).append((part, p, q))
    named = "part string, ca int, cb int"
    # each block of a cell meets each of the other's, a cell's own blocks once
    own = cells.where("not whole").select("part", F.col("cell").alias("ca"), F.col("cell").alias("cb"), F.col("blocks").alias("na"), F.col("blocks").alias("nb"))
    size = cells.select("part", "cell", "blocks")
    side = lambda c, n: F.broadcast(size.where("cell > 0").select("part", F.col("cell").alias(c), F.col("blocks").alias(n)))
    pairs = own
    if near:
        met = F.broadcast(spark.createDataFrame(near, named)).join(side("ca", "na"), ["part", "ca"]).join(side("cb", "nb"), ["part", "cb"])
        pairs = own.unionByName(met.select(*own.columns))
    left = pairs.select("part", "ca", "cb", F.explode(F.sequence(F.lit(0), F.col("na") - 1)).alias("ba"), "nb")
    left = left.select("part", "ca", "cb", "ba", F.explode(F.sequence(F.lit(0), F.col("nb") - 1)).alias("bb"))
    left = left.where("ca < cb or ba <= bb").withColumn("unit", F.concat_ws("/", "part", "ca", "ba", "cb", "bb"))
    goes = left.select("part", F.col("ca").alias("cell"), F.col("ba").alias("blk"), "unit", F.lit(0).alias("side"))
    goes = goes.unionByName(left.where("ca <> cb or ba <> bb").select("part", F.col("cb").alias("cell"), F.col("bb").alias("blk"), "unit", F.lit(1).alias("side")))
    dealt = attach(placed, size, ["part", "cell"]).withColumn("blk", F.pmod(F.xxhash64("node"), F.col("blocks")).cast("int"))
    sent = dealt.join(goes, ["part", "cell", "blk"]).select("unit", "side", "node", "mult", "vector")

    def work(t: pa.Table) -> pa.Table:
        t = t.combine_chunks()
        node, side, w = (t.column(c).to_numpy() for c in ("node", "side", "mult"))
        if len(node) < 2:
            return pa.table({"node": node[:0], "n": node[:0], "root": node[:0]})
        values = t.column("vector").combine_chunks().flatten().to_numpy(zero_copy_only=False)
        n, root = links_within(unit(values.reshape(len(node), -1)), w, side, cosine)
        return pa.table({"node": node[n > 0], "n": n[n > 0], "root": node[root][n > 0]})

    found = sent.groupBy("unit").applyInArrow(work, "node long, n long, root long")
    if held:  # cells that link as a whole
        inside = cells.where("whole and weight > 1").select("part", "cell", F.col("weight").alias("extra"), F.col("first").alias("root"))
        inside = placed.join(F.broadcast(inside), ["part", "cell"]).select("node", (F.col("extra") - F.col("mult")).alias("n"), "root")
        found = found.unionByName(inside.where("n > 0 or node <> root"))
    if joined:
        both = spark.createDataFrame(joined + [(p, b, a) for p, a, b in joined], named)
        other = F.broadcast(cells.where("cell > 0").select("part", F.col("cell").alias("cb"), "weight", F.col("first").alias("root")))
        met = both.join(other, ["part", "cb"]).select("part", F.col("ca").alias("cell"), F.col("weight").alias("n"), "root")
        met = F.broadcast(met.groupBy("part", "cell").agg(F.sum("n").alias("n"), F.collect_list("root").alias("roots")))
        rows = placed.join(met, ["part", "cell"])
        found = found.unionByName(rows.select("node", "n", F.col("node").alias("root")))
        tied = rows.select("node", F.explode("roots").alias("root")).join(F.broadcast(cells.select(F.col("first").alias("node"))), "node", "left_semi")
        found = found.unionByName(tied.select("node", F.lit(0).cast("long").alias("n"), "root"))
    found = materialise(found)
    return found.groupBy("node").agg(F.sum("n").alias("n")), found.where("node <> root").select(F.col("node").alias("a"), F.col("root").alias("b"))


def near_duplicates(rows: DataFrame, *, vec_id: str = "vec_id", vector: str = "embedding", label: str = "label", cosine: float = MIN_COSINE, block: int = BLOCK) -> DataFrame:
    """``(vec_id, n_links, component_id, kept)``, one row per input row."""
    rows = rows.select(F.col(vec_id).cast("long").alias("vec_id"), F.col(vector).cast("array<float>").alias("vector"), F.col(label).cast("string").alias("label"))
    live = _usable(F.col("vector")) & F.col("label").isNotNull() & F.col("vec_id").isNotNull()
    part = F.concat_ws(":", F.size("vector").cast("string"), F.col("label"))
    rows = rows.withColumn("live", live).withColumn("part", part)
    # 128 bits that stand for a label's vector where it is joined
    print_of = (F.xxhash64("part", "vector").alias("h1"), F.xxhash64("vector", F.lit(1), "part").alias("h2"))
    used = rows.where("live")
    # a node is a vector of a label; ids may repeat, so they only name what is found
    distinct = used.groupBy("part", "vector").agg(F.min("vec_id").alias("first"), F.count("*").alias("mult"))
    distinct = materialise(distinct.select("*", *print_of, F.monotonically_increasing_id().alias("node")))
    counts, edges = near_pairs(distinct.select("node", "mult", "part", "vector"), cosine, block)
    nodes = distinct.select("node", "first", "mult", "h1", "h2")
    tree = materialise(components(edges).join(nodes.select("node", "first"), "node"))
    names = attach(tree.select("node", "root"), tree.groupBy("root").agg(F.min("first").alias("component_id")), "root").select("node", "component_id")
    named = nodes.join(counts, "node", "left").join(names, "node", "left")
    named = named.select("h1", "h2", (F.coalesce("n", F.lit(0)) + F.col("mult") - 1).alias("n_links"), F.coalesce("component_id", "first").alias("component_id"))
    linked = attach(used.select("vec_id", *print_of), named, ["h1", "h2"]).select("vec_id", "n_links", "component_id")
    alone = rows.where("not live").select("vec_id", F.lit(0).cast("long").alias("n_links"), F.col("vec_id").alias("component_id"))
    return linked.unionByName(alone).withColumn("kept", F.coalesce(F.col("vec_id") == F.col("component_id"), F.lit(True)))


def op2(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(table(spark, sf_dir, "embeddings"))


ORACLE_SQL = """
WITH RECURSIVE u AS (
  SELECT vec_id, label, list_transform(embedding, lambda v: CAST(v AS DOUBLE)) AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL),
v AS (SELECT vec_id, label, e, sqrt(list_dot_product(e, e)) AS n FROM u),
p AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id
      WHERE a.n > 0 AND b.n > 0 AND list_dot_product(a.e, b.e) / (a.n * b.n) >= 0.93),
r AS (SELECT vec_id, vec_id AS seen FROM embeddings UNION SELECT r.vec_id, p.b FROM r JOIN p ON r.seen = p.a),
c AS (SELECT vec_id, min(seen) AS component_id FROM r GROUP BY vec_id),
k AS (SELECT a AS vec_id, count(*) AS n_links FROM p GROUP BY a)
SELECT c.vec_id, CAST(coalesce(k.n_links, 0) AS BIGINT) AS n_links, c.component_id, c.vec_id = c.component_id AS kept
FROM c LEFT JOIN k ON c.vec_id = k.vec_id
"""
