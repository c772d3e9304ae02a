"""Operator 8: near-duplicate vectors by dual traversal of cover trees; exact pairs with cosine >= 0.98 inside a label.

Equal vectors of a label are one point with a weight. A label of more than CELL points is cut into cells by nearest pivot (pivots are a
bounded sample of its points; every point is put into a cell) and cells into blocks of about CELL points by hash. In each task that compares two
blocks, either gets a cover tree: nested nodes whose radii halve (built again for every pair of blocks). Pairs of blocks meet unless their cells lie farther apart than covering radii
and the threshold allow. Two trees are traversed together: a pair of nodes is left out when even its nearest members are too far
apart, counted whole when even its farthest members are near enough, and opened otherwise; points meet by their exact cosine.
A block pair returns counts and a spanning forest of its links, never the links themselves.

In high dimension without clusters no covering bound prunes, and single points meet one by one in matrix products: then the work
is quadratic in a label's points, as it is for any exact metric tree; what stays bounded is memory and the size of a task.

Null labels, null, empty or zero vectors and such with null or non-finite components link with nothing; vectors of different length
do not link. Equal means equal components; groups are named by 64-bit hashes. Repeated rows count as separate vectors. A row with a
null vec_id is kept with a null component unless others join it.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import components, extended, partitions, stored, table

COSINE = 0.98
CELL = 2048
#: Pivots of one label, and of all labels together.
PIVOTS, ALL_PIVOTS = 64, 32_768
LEVELS = (1.0, 0.5, 0.25, 0.125)
SLACK = 1e-7
GROUP = ["label", "dims"]


def reach(cosine: float) -> float:
    """Distance of unit vectors at this cosine."""
    return float(np.sqrt(2 - 2 * cosine))


def points(vectors: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(vec_id, point) for all rows, point null where nothing can link; and the points with weight and vector."""
    e = F.transform("embedding", lambda v: v.cast("double"))
    sound = F.col("label").isNotNull() & F.col("embedding").isNotNull() & (F.size("embedding") > 0)
    finite = F.forall("embedding", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf"))) & F.exists("embedding", lambda v: v != 0)
    point = F.when(sound & F.coalesce(finite, F.lit(False)), F.xxhash64(F.col("label").cast("string"), F.transform(e, lambda v: v + 0.0)))
    rows = vectors.select("vec_id", "label", e.alias("v"), point.alias("point"))
    merged = rows.where("point is not null").groupBy("point").agg(F.count("*").alias("weight"), F.min("vec_id").alias("low"), F.first("label").cast("string").alias("label"), F.first("v").alias("v"))
    return rows.select("vec_id", "point"), merged.withColumn("dims", F.size("v"))


def matrix(column) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    return column.flatten().to_numpy(zero_copy_only=False).reshape(len(column), -1) if len(column) else np.zeros((0, 1))


class CoverTree:
    """Nested cover of unit vectors; members of a node lie side by side in `order`."""

    def __init__(self, x: np.ndarray, levels: tuple[float, ...] = LEVELS):
        self.raw, self.norm = x, np.linalg.norm(x, axis=1)
        self.unit = x / self.norm[:, None]
        self.order: list[int] = []
        self.nodes: list[tuple[int, int, int, float, list[int]]] = []  # begin, end, centre, radius, children
        self.top = self.cover(np.arange(len(x)), 0, levels)

    def cover(self, rows: np.ndarray, level: int, levels: tuple[float, ...]) -> list[int]:
        """Nodes of this level over rows: centres farther apart than the radius, each point at the nearest of the centres that cover it first."""
        radius, made = levels[level], []
        left = rows
        while len(left):
            head = left[:64]
            gaps = distances(self.unit[head], self.unit[head])
            chosen: list[int] = []
            for i in range(len(head)):
                if not chosen or gaps[i, chosen].min() > radius:
                    chosen.append(i)
            centres = head[chosen]
            d = distances(self.unit[left], self.unit[centres])
            nearest, least = d.argmin(axis=1), d.min(axis=1)
            covered = least <= radius + SLACK
            for k, centre in enumerate(centres):
                members = left[covered & (nearest == k)]
                begin, node = len(self.order), len(self.nodes)
                self.nodes.append((begin, begin, int(centre), 0.0, []))
                if len(members) > 1 and level + 1 < len(levels):
                    # the centre stays a centre below
                    below = self.cover(np.concatenate([[centre], members[members != centre]]), level + 1, levels)
                else:
                    self.order.extend(members.tolist())
                    below = []
                far = float(distances(self.unit[members], self.unit[centre : centre + 1]).max()) if len(members) > 1 else 0.0
                self.nodes[node] = (begin, len(self.order), int(centre), far, below)
                made.append(node)
            left = left[~covered]
        return made


def distances(x: np.ndarray, y: np.ndarray) -> np.ndarray:
    return np.sqrt(np.maximum(2 - 2 * (x @ y.T), 0))


class DualTraversal:
    """Link counts by weight and a spanning forest over the points of two trees (or one with itself)."""

    def __init__(self, a: CoverTree, b: CoverTree, wa: np.ndarray, wb: np.ndarray, cosine: float = COSINE):
        self.a, self.b, self.same, self.cosine, self.eps = a, b, a is b, cosine, reach(cosine)
        self.wa, self.wb = wa, wb
        self.na, self.nb = np.zeros(len(a.raw), np.int64), np.zeros(len(b.raw), np.int64)
        self.oa, self.ob = np.array(a.order, int), np.array(b.order, int)
        self.links: list[np.ndarray] = []
        self.compared = self.whole = self.pruned = 0
        if len(a.raw) and len(b.raw):
            self.meet(a.top, b.top)

    def join(self, i: np.ndarray, j: np.ndarray) -> None:
        """Links between rows i of a and j of b, pair by pair."""
        if self.same:
            i, j = i[i != j], j[i != j]
        np.add.at(self.na, i, self.wb[j])
        if not self.same:
            np.add.at(self.nb, j, self.wa[i])
        if len(i):
            self.links.append(np.stack([i, j], axis=1))

    def dense(self, i: np.ndarray, j: np.ndarray) -> None:
        """All points of two rows lists against each other, in blocks."""
        for k in range(0, len(i), 1024):
            part = i[k : k + 1024]
            cos = (self.a.raw[part] @ self.b.raw[j].T) / (self.a.norm[part][:, None] * self.b.norm[j][None, :])
            self.compared += cos.size
            x, y = np.nonzero(cos >= self.cosine)
            self.join(part[x], j[y])

    def meet(self, left: list[int], right: list[int]) -> None:
        a, b = self.a, self.b
        ca, cb = np.array([a.nodes[x][2] for x in left]), np.array([b.nodes[x][2] for x in right])
        ra, rb = np.array([a.nodes[x][3] for x in left]), np.array([b.nodes[x][3] for x in right])
        ka, kb = (np.array([t.nodes[x][1] - t.nodes[x][0] for x in side]) for t, side in ((a, left), (b, right)))
        for at in range(0, len(left), 1024):
            s = slice(at, at + 1024)
            d = distances(a.unit[ca[s]], b.unit[cb])
            open_ = d <= ra[s][:, None] + rb[None, :] + self.eps + SLACK
            self.pruned += int((~open_).sum())
            single = open_ & (ka[s][:, None] == 1) & (kb[None, :] == 1)
            if single.any():
                x, y = np.nonzero(single)
                i, j = ca[s][x], cb[y]
                self.compared += len(i)
                cos = np.einsum("ij,ij->i", a.raw[i], b.raw[j]) / (a.norm[i] * b.norm[j])
                self.join(i[cos >= self.cosine], j[cos >= self.cosine])
            for x, y in zip(*np.nonzero(open_ & ~single), strict=True):
                self.open(left[at + x], right[y], float(d[x, y]))

    def open(self, p: int, q: int, gap: float) -> None:
        pb, pe, _, pr, pc = self.a.nodes[p]
        qb, qe, _, qr, qc = self.b.nodes[q]
        i, j = self.oa[pb:pe], self.ob[qb:qe]
        if gap + pr + qr <= self.eps - SLACK or (self.same and p == q and 2 * pr <= self.eps - SLACK):
            # all members link: counted whole, joined by a star on either side
            self.whole += 1
            wi, wj = int(self.wa[i].sum()), int(self.wb[j].sum())
            self.na[i] += wj - (self.wb[i] if self.same and p == q else 0)
            if not self.same:
                self.nb[j] += wi
            self.links += [np.stack([i, np.full(len(i), j[0])], axis=1), np.stack([np.full(len(j), i[0]), j], axis=1)]
        elif not pc and not qc:
            self.dense(i, j)
        elif self.same and p == q:
            self.meet(pc, pc)  # so nodes that meet are always the same or disjoint
        elif pc and (pr >= qr or not qc):
            self.meet(pc, [q])
        else:
            self.meet([p], qc)

    def forest(self) -> tuple[np.ndarray, np.ndarray]:
        """(side * size + row, root) for every linked point: least member of its component here."""
        n = len(self.a.raw)
        if not self.links:
            return np.zeros(0, int), np.zeros(0, int)
        pairs = np.concatenate(self.links)
        if not self.same:
            pairs = pairs + np.array([0, n])
        label = np.arange(n if self.same else n + len(self.b.raw))
        while True:
            low = np.minimum(label[pairs[:, 0]], label[pairs[:, 1]])
            new = label.copy()
            np.minimum.at(new, pairs[:, 0], low)
            np.minimum.at(new, pairs[:, 1], low)
            new = new[new]
            if (new == label).all():
                break
            label = new
        linked = np.unique(pairs)
        return linked, label[linked]


TREE = "point long, weight long, v array<double>"


def blocks(pts: DataFrame, cell: int = CELL) -> tuple[DataFrame, DataFrame]:
    """Points with (label, dims, cell, block); and cells with pivot and radius."""
    spark = pts.sparkSession
    sizes = pts.groupBy(*GROUP).agg(F.count("*").alias("n"))
    large = stored(sizes.where(F.col("n") > cell), "cover-large")
    total = large.agg(F.sum("n")).first()[0] or 0
    share = min(1.0, ALL_PIVOTS * cell / total) if total else 1.0
    wanted = large.select(*GROUP, F.least(F.lit(PIVOTS), F.ceil(F.col("n") * share / cell)).cast("int").alias("k"), "n")
    # the pivots are the points of smallest hash: a threshold first, so that few rows are ranked
    odds = pts.join(wanted, GROUP).where(F.pmod(F.xxhash64("point", F.lit(5)), F.lit(1 << 40)) < (F.col("k") * 8 + 64) / F.col("n") * float(1 << 40))
    ranked = odds.withColumn("cell", F.row_number().over(Window.partitionBy(*GROUP).orderBy(F.xxhash64("point", F.lit(5)), "point"))).where("cell <= k")
    pivots: dict[tuple[str, int], np.ndarray] = {}
    for r in ranked.orderBy(*GROUP, "cell").select(*GROUP, "v").collect():  # at most ALL_PIVOTS and one for each large label
        pivots.setdefault((r["label"], r["dims"]), []).append(r["v"])
    pivots = {k: (lambda x: x / np.linalg.norm(x, axis=1, keepdims=True))(np.array(v)) for k, v in pivots.items()}
    shared = spark.sparkContext.broadcast(pivots)

    def assign(batches):
        for batch in batches:
            labels, dims = batch.column("label").to_pylist(), batch.column("dims").to_pylist()
            cells, gaps = np.zeros(len(labels), np.int32), np.zeros(len(labels))
            groups: dict = {}
            for i, key in enumerate(zip(labels, dims, strict=True)):
                groups.setdefault(key, []).append(i)
            for key, rows in groups.items():
                if key in shared.value:
                    x = matrix(batch.column("v").take(pa.array(rows)))
                    d = distances(x / np.linalg.norm(x, axis=1, keepdims=True), shared.value[key])
                    cells[rows], gaps[rows] = d.argmin(axis=1), d.min(axis=1)
            yield pa.RecordBatch.from_arrays([*batch.columns, pa.array(cells), pa.array(gaps)], names=[*batch.schema.names, "cell", "gap"])

    put = stored(pts.mapInArrow(assign, extended(pts.schema, "cell int, gap double")), "cover-cells")
    cells = put.groupBy(*GROUP, "cell").agg(F.count("*").alias("n"), F.max("gap").alias("radius"))
    cells = stored(cells.withColumn("blocks", F.ceil(F.col("n") / cell).cast("int")).drop("n"), "cover-radii")
    here = put.join(cells.drop("radius"), [*GROUP, "cell"]).withColumn("block", F.pmod(F.xxhash64("point", F.lit(9)), F.col("blocks")).cast("int")).drop("blocks", "gap")
    near_cells = cells.select(*GROUP, F.col("cell").alias("ca"), F.col("radius").alias("ra"), F.col("blocks").alias("na")).join(cells.select(*GROUP, F.col("cell").alias("cb"), F.col("radius").alias("rb"), F.col("blocks").alias("nb")), GROUP).where("ca <= cb")

    def apart(batches):
        for batch in batches:
            keep = []
            for i, r in enumerate(batch.to_pylist()):
                p = shared.value.get((r["label"], r["dims"]))
                gap = 0.0 if p is None or r["ca"] == r["cb"] else float(distances(p[r["ca"] : r["ca"] + 1], p[r["cb"] : r["cb"] + 1])[0, 0])
                if gap <= r["ra"] + r["rb"] + reach(COSINE) + SLACK:
                    keep.append(i)
            yield batch.take(pa.array(keep, pa.int64()))

    return here, near_cells.mapInArrow(apart, near_cells.schema)


def links(pts: DataFrame, cell: int = CELL) -> tuple[DataFrame, DataFrame]:
    """(point, n) weighted link counts to other points, and edges (a, b) of a spanning forest."""
    here, near_cells = blocks(pts, cell)
    here = stored(here.select(*GROUP, "cell", "block", "point", "weight", "v"), "cover-blocks")
    ids = near_cells.withColumn("ba", F.explode(F.sequence(F.lit(0), F.col("na") - 1))).withColumn("bb", F.explode(F.sequence(F.lit(0), F.col("nb") - 1))).where("ca < cb or ba <= bb")
    tasks = stored(ids.select(*GROUP, "ca", "ba", "cb", "bb", F.xxhash64(*GROUP, "ca", "ba", "cb", "bb").alias("task")), "cover-tasks")
    sides = tasks.select(*GROUP, F.col("ca").alias("cell"), F.col("ba").alias("block"), "task", F.lit(0).alias("side"), ((F.col("ca") == F.col("cb")) & (F.col("ba") == F.col("bb"))).alias("alone"))
    sides = sides.unionByName(tasks.where("ca <> cb or ba <> bb").select(*GROUP, F.col("cb").alias("cell"), F.col("bb").alias("block"), "task", F.lit(1).alias("side"), F.lit(False).alias("alone")))
    rows = here.join(sides, [*GROUP, "cell", "block"]).select("task", "side", "alone", "point", "weight", "v")

    def compare(group: pa.Table) -> pa.Table:
        side = group.column("side").to_numpy()
        parts = []
        for s in (0, 1):
            mine = group.take(pa.array(np.flatnonzero(side == s)))
            mine = mine.take(pc.sort_indices(mine.column("point")))
            parts.append((mine.column("point").to_numpy(), mine.column("weight").to_numpy(), CoverTree(matrix(mine.column("v")))))
        (pa_, wa, ta), (pb, wb, tb) = parts
        if group.column("alone")[0].as_py():
            (pb, wb, tb) = parts[0]
        found = DualTraversal(ta, tb, wa, wb)
        names = pa_ if found.same else np.concatenate([pa_, pb])
        counts = found.na if found.same else np.concatenate([found.na, found.nb])
        linked, root = found.forest()
        some = np.flatnonzero(counts)
        points_ = np.concatenate([names[some], names[linked]]).astype(np.int64)
        return pa.table({"point": points_, "n": np.concatenate([counts[some], np.zeros(len(linked), np.int64)]).astype(np.int64), "root": pa.array(np.concatenate([names[some], names[root]]).astype(np.int64))})

    out = stored(rows.repartition(partitions(pts.sparkSession), "task").groupBy("task").applyInArrow(compare, "point long, n long, root long"), "cover-links")
    return out.groupBy("point").agg(F.sum("n").alias("n")), out.where("point <> root").select(F.col("point").alias("a"), F.col("root").alias("b"))


def deduplicated(vectors: DataFrame, cell: int = CELL) -> DataFrame:
    """(vec_id, n_links, component_id, kept) for every row."""
    rows, pts = points(vectors)
    pts = stored(pts, "cover-points")
    counts, edges = links(pts, cell)
    roots = stored(components(edges, "cover"), "cover-roots")
    known = pts.select("point", "weight", "low").join(counts, "point", "left").join(roots.withColumnRenamed("node", "point"), "point", "left")
    known = stored(known.select("point", "low", (F.coalesce("n", F.lit(0)) + F.col("weight") - 1).alias("n_links"), F.coalesce("root", "point").alias("root")), "cover-known")
    lows = known.groupBy("root").agg(F.min("low").alias("component"))
    found = rows.join(known.join(lows, "root").select("point", "n_links", "component"), "point", "left")
    component = F.coalesce("component", "vec_id")
    return found.select("vec_id", F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), component.alias("component_id"), F.col("vec_id").eqNullSafe(component).alias("kept"))


def op8_embedding_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return deduplicated(table(spark, sf_dir, "embeddings"))
