"""Exact top-k inner products by searching two cover trees against each other.

Vectors are dealt to blocks around pivots; a pivot's block is split by a hash of the id where it
is large, so that no group of equal vectors meets in one task. Each block becomes a cover tree, and
the queries of a block another one. A pair of nodes is passed over when the largest inner
product that their covering radii allow is below the worst kth score of the node's queries. The
first round searches each query group in the blocks of its own pivot and gives it kth scores; the
second visits only blocks whose radii could still beat them. Scores are exact integers: products
of doubles while they stay under 2^53, of longs beyond; inputs whose products could
pass a long raise an error instead of wrapping.

Vectors that are null or hold null or non-finite components take no part. Shorter vectors count
as padded with zeros. Rows repeating an id are candidates each, except for the query of that id.
A null id takes no part. Empty tables give empty tables. Columns other than the id and the vector
are not read, whatever their names.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
import pyarrow.compute
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from seqphrase.llm.common import stage_table

#: Rows of a leaf; ratio of the scales of two levels.
LEAF, BASE = 128, 1.3
#: Stands for no score yet; its negative is a long too.
NONE = -(2**63 - 1)
#: Rows that choose pivots (partitioning only, never results), most pivots, vectors a block, query groups a task.
PIVOT_SAMPLE, MOST_PIVOTS, BLOCK_ROWS, GROUPS_A_TASK = 20_000, 1024, 8192, 32


def farthest_first(x: np.ndarray, most: int, enough: float) -> tuple[np.ndarray, np.ndarray]:
    """Centres picked farthest from those before, until all lie within ``enough``; and nearest centre of each row."""
    picked, nearest = [0], np.zeros(len(x), np.int64)
    dist = ((x - x[0]) ** 2).sum(1)
    while len(picked) < most and dist.max() > enough * enough:
        new = int(dist.argmax())
        d = ((x - x[new]) ** 2).sum(1)
        closer = d < dist
        nearest[closer], dist = len(picked), np.minimum(d, dist)
        picked.append(new)
    return np.array(picked), nearest


def scale_of(square: float) -> int:
    """Lowest level whose scale is at least the root of ``square``."""
    level = int(np.ceil(np.log(square) / (2 * np.log(BASE))))
    while BASE ** (2 * level) < square:  # rounding of the logarithm
        level += 1
    return level


class CoverTree:
    """Points of a level l are more than BASE^l apart, hold those of the level above, and have every row within BASE^l of one of them.

    A node is a point at a level with its measured covering radius; its children are the points of the
    next level that joins new ones, each below its nearest point. Subtrees of few rows end in leaves,
    small siblings share one. A level that would hold over a quarter of the rows is not built:
    rows hang in leaves below the last whole level, nearest first.
    """

    def __init__(self, ids: np.ndarray, x: np.ndarray, keep_equal: int | None = None):
        order = np.argsort(ids, kind="stable")
        self.ids, self.x, self.nodes = ids[order], x[order], []  # node: (point, radius, rows, children)
        self.levels: list[tuple[int, int, np.ndarray]] = []  # level, number of its points, the nearest of them for each row
        self.root = None
        if len(ids):
            rows = self._net(keep_equal)
            self.owners = [self.levels[-1][2]]
            for (_, above, nearest), (_, count, _) in zip(self.levels[-2::-1], self.levels[:0:-1]):
                up = np.concatenate([np.arange(above), nearest[self.points[above:count]]])
                self.owners.insert(0, up[self.owners[0]])
            self.root = self._grow(rows, 0, 0)
            del self.owners

    def _net(self, keep_equal: int | None) -> np.ndarray:
        """Points and levels, from the top down: a point farthest from all before is next, so each level is a run of them.

        Gives the rows to hang in the tree. Of rows that equal a point only the ``keep_equal`` smallest
        ids are hung: of equal scores no others can be among the best.
        """
        x, n = self.x, len(self.x)
        square = (x * x).sum(1)

        def apart(i):  # squared
            d = np.maximum(square - 2 * (x @ x[i]) + square[i], 0)
            d[i] = 0
            return d

        points = [int(((x - x.mean(axis=0)) ** 2).sum(1).argmin())]
        dist, nearest = apart(points[0]), np.zeros(n, np.int64)
        far = float(dist.max())
        level = scale_of(far) if far else 0
        self.levels.append((level, 1, nearest.copy()))
        while far > 0 and np.bincount(nearest[dist > 0]).max() > LEAF:
            level = scale_of(far) - 1
            while far > BASE ** (2 * level) and len(points) <= n // 4:
                new = int(dist.argmax())
                d = apart(new)
                closer = d < dist
                nearest[closer], dist = len(points), np.minimum(d, dist)
                points.append(new)
                far = float(dist.max())
            if far > BASE ** (2 * level):
                break
            self.levels.append((level, len(points), nearest.copy()))
        self.points = np.array(points)
        if keep_equal is None:
            return np.arange(n)
        equal = np.flatnonzero(dist == 0)
        equal = equal[np.argsort(nearest[equal], kind="stable")]
        group = nearest[equal]
        rank = np.arange(len(equal)) - np.searchsorted(group, group)
        return np.setdiff1d(np.arange(n), equal[rank >= keep_equal], assume_unique=True)

    def _node(self, point: np.ndarray, rows: np.ndarray) -> int:
        self.nodes.append((point, float(np.sqrt(((self.x[rows] - point) ** 2).sum(1).max())), rows, []))
        return len(self.nodes) - 1

    def _grow(self, rows: np.ndarray, at: int, k: int) -> int:
        point = self.x[self.points[k]]
        here = self._node(point, rows)
        if len(rows) <= LEAF:
            return here
        children, parts = self.nodes[here][3], [rows]
        while len(parts) == 1 and at + 1 < len(self.levels):  # levels where the point is its own only child make no nodes
            at += 1
            owner = self.owners[at][rows]
            order = np.argsort(owner, kind="stable")
            parts = np.split(rows[order], np.flatnonzero(np.diff(owner[order])) + 1)
        small = []
        for part in parts:
            if len(parts) > 1 and 4 * len(part) > LEAF:
                children.append(self._grow(part, at, int(self.owners[at][part[0]])))
            else:
                small.append(part)
        if small:
            rest = np.concatenate(small)
            rest = rest[np.argsort(((self.x[rest] - point) ** 2).sum(1), kind="stable")]
            children += [self._node(point, rest[i : i + LEAF]) for i in range(0, len(rest), LEAF)]
        self.nodes[here] = (*self.nodes[here][:2], None, children)
        return here


class BestScores:
    """The k best (score, id) of each query, ties to the smaller id."""

    def __init__(self, ids: np.ndarray, k: int):
        self.ids, self.k = ids, k
        self.score = np.full((len(ids), k), NONE, np.int64)
        self.found = np.full((len(ids), k), np.iinfo(np.int64).max)

    def worst(self, rows: np.ndarray) -> float:
        return float(self.score[rows, -1].min())

    def offer(self, rows: np.ndarray, score: np.ndarray, ids: np.ndarray) -> None:
        score = np.where(self.ids[rows][:, None] == ids[None, :], NONE, score)
        hope = score.max(axis=1) >= self.score[rows, -1]
        rows, score = rows[hope], score[hope]
        if not len(rows):
            return
        both = np.concatenate([self.score[rows], score], axis=1)
        who = np.concatenate([self.found[rows], np.broadcast_to(ids, score.shape)], axis=1)
        by_id = np.argsort(who, axis=1, kind="stable")
        both, who = np.take_along_axis(both, by_id, 1), np.take_along_axis(who, by_id, 1)
        best = np.argsort(-both, axis=1, kind="stable")[:, : self.k]
        self.score[rows], self.found[rows] = np.take_along_axis(both, best, 1), np.take_along_axis(who, best, 1)

    def table(self) -> pa.Table:
        q, r = np.nonzero(self.score > NONE)
        return pa.table({"query_id": self.ids[q], "vec_id": self.found[q, r], "score": self.score[q, r]})


def ceiling(a: np.ndarray, ra: float, b: np.ndarray, rb: float) -> float:
    """Largest inner product of points within ra of a and rb of b, a little above for rounding."""
    na, nb = np.sqrt(a @ a), np.sqrt(b @ b)
    top = a @ b + ra * nb + rb * na + ra * rb
    return float(top + 1e-9 * (na + ra) * (nb + rb) + 1e-9)


def rows_below(tree: CoverTree, at: int, memo: dict) -> np.ndarray:
    if at not in memo:
        _, _, rows, children = tree.nodes[at]
        memo[at] = rows if rows is not None else np.concatenate([rows_below(tree, c, memo) for c in children])
    return memo[at]


def products(a: np.ndarray, b: np.ndarray, doubles: bool) -> np.ndarray:
    """Inner products as longs; doubles hold them exactly where ``doubles`` says so."""
    return (a @ b.T).astype(np.int64) if doubles else a.astype(np.int64) @ b.astype(np.int64).T


def search(queries: CoverTree, data: CoverTree, best: BestScores, doubles: bool = True) -> int:
    """Dual traversal, most promising pairs first; gives the number of leaf pairs that were scored."""
    scored, memo = 0, {}
    if queries.root is None or data.root is None:
        return 0
    stack = [(np.inf, queries.root, data.root)]
    while stack:
        top, q, d = stack.pop()
        if top < best.worst(rows_below(queries, q, memo)):
            continue
        qc, qr, qrows, qkids = queries.nodes[q]
        dc, dr, drows, dkids = data.nodes[d]
        if not qkids and not dkids:
            best.offer(qrows, products(queries.x[qrows], data.x[drows], doubles), data.ids[drows])
            scored += 1
            continue
        if dkids and (not qkids or dr >= qr):
            pairs = [(ceiling(qc, qr, *data.nodes[c][:2]), q, c) for c in dkids]
        else:
            pairs = [(ceiling(dc, dr, *queries.nodes[c][:2]), c, d) for c in qkids]
        stack += sorted(pairs, key=lambda p: p[0])
    return scored


def matrix(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    rows = column.to_pylist()
    wide = max(map(len, rows), default=0)
    if all(len(r) == wide for r in rows):
        return np.array(rows, np.float64).reshape(len(rows), wide)
    return np.array([r + [0.0] * (wide - len(r)) for r in rows], np.float64)


def pad(x: np.ndarray, wide: int) -> np.ndarray:
    return np.pad(x, ((0, 0), (0, wide - x.shape[1]))) if x.shape[1] < wide else x


def quantised(vectors: DataFrame, scale: float, id_col: str, vec_col: str) -> DataFrame:
    """``vec_id``, ``v`` (floor of scale times each component, as doubles) of the vectors that take part."""
    bad = lambda c: c.isNull() | F.isnan(c) | c.isin(float("inf"), float("-inf"))
    v = F.col(vec_col).cast("array<double>")
    good = vectors.select(F.col(id_col).cast("bigint").alias("vec_id"), v.alias("v")).where(F.col("vec_id").isNotNull() & F.col("v").isNotNull() & ~F.exists("v", bad))
    return good.select("vec_id", F.transform("v", lambda c: F.floor(c * scale).cast("double")).alias("v"))


def top_inner_products(vectors: DataFrame, k: int = 20, query_modulus: int = 20, scale: float = 64.0, id_col: str = "vec_id", vec_col: str = "embedding", block_rows: int = BLOCK_ROWS) -> DataFrame:
    """k highest integer inner products of every query (id divisible by ``query_modulus``): query_id, rank, vec_id, score."""
    spark = vectors.sparkSession
    points = quantised(vectors, scale, id_col, vec_col)
    shape = points.agg(F.count(F.lit(1)).alias("n"), F.max(F.size("v")).alias("wide"), F.max(F.aggregate("v", F.lit(0.0), lambda a, c: F.greatest(a, F.abs(c)))).alias("most")).first()
    empty = spark.createDataFrame([], "query_id bigint, rank int, vec_id bigint, score bigint")
    if not shape["n"]:
        return empty
    wide = max(shape["wide"], 1)
    doubles = shape["most"] ** 2 * wide < 2.0**53
    if shape["most"] ** 2 * wide >= 2.0**63:
        raise OverflowError("inner products could pass 2^63")
    wanted = int(min(MOST_PIVOTS, max(1, -(-shape["n"] // block_rows))))
    sample = points.sample(fraction=min(1.0, PIVOT_SAMPLE / shape["n"]), seed=7).limit(PIVOT_SAMPLE).select("v").toArrow()  # bounded; chooses blocks only
    x = pad(matrix(sample["v"]), wide) if sample.num_rows else np.zeros((1, wide))
    pivots = x[farthest_first(x, wanted, 0.0)[0]]

    def deal(batches):
        for b in batches:
            x = pad(matrix(b.column(1)), wide)
            near = np.argmin((pivots**2).sum(1) - 2 * x @ pivots.T, axis=1) if len(x) else np.empty(0, np.int64)
            yield pa.RecordBatch.from_arrays([b.column(0), b.column(1), pa.array(near.astype(np.int64))], names=["vec_id", "v", "pivot"])

    dealt = stage_table(points.mapInArrow(deal, "vec_id bigint, v array<double>, pivot bigint"), "dealt")
    sizes = {r["pivot"]: r["n"] for r in dealt.groupBy("pivot").agg(F.count(F.lit(1)).alias("n")).collect()}  # at most MOST_PIVOTS rows
    splits = F.create_map(*[F.lit(int(i)) for p, n in sizes.items() for i in (p, -(-n // block_rows))])[F.col("pivot").cast("int")]
    blocked = dealt.withColumn("part", F.pmod(F.xxhash64("vec_id"), splits).cast("bigint"))

    def grow(keep_equal):
        def build(key, t):
            tree = CoverTree(t["vec_id"].to_numpy(), pad(matrix(t["v"]), wide), keep_equal)
            centre = tree.x.mean(axis=0)  # blocks are compared by balls around their means
            radius = float(np.sqrt(((tree.x - centre) ** 2).sum(1).max()))
            return pa.table({"pivot": [key[0].as_py()], "part": [key[1].as_py()], "centre": [centre.tolist()], "radius": [radius], "tree": pa.array([pickle.dumps(tree, 5)], pa.binary())})

        return build

    shape_of = "pivot bigint, part bigint, centre array<double>, radius double, tree binary"
    data = stage_table(blocked.groupBy("pivot", "part").applyInArrow(grow(k + 1), shape_of), "blocks")
    asked = blocked.where(F.col("vec_id") % query_modulus == 0).dropDuplicates(["vec_id", "v"])
    groups = stage_table(asked.groupBy("pivot", "part").applyInArrow(grow(None), shape_of), "queries")
    groups = groups.withColumn("group", F.concat_ws("-", "pivot", "part"))
    data = data.withColumn("block", F.concat_ws("-", "pivot", "part"))

    def visit(with_start):
        def run(key, visits, blocks):
            out = []
            trees = [pickle.loads(t) for t in blocks["tree"].to_pylist()]
            starts = visits["pairs"].to_pylist() if with_start else [None] * visits.num_rows
            for raw, start in zip(visits["tree"].to_pylist(), starts):
                q = pickle.loads(raw)
                best = BestScores(q.ids, k)
                floor = {p["query_id"]: p["kth"] for p in start or []}
                for i, v in enumerate(q.ids.tolist()):  # known kth scores prune; equal ones may still win by id
                    if v in floor:
                        best.score[i], best.found[i] = floor[v], np.iinfo(np.int64).max
                for tree in trees:
                    search(q, tree, best, doubles)
                t = best.table()
                out.append(t.filter(pa.compute.less(t["vec_id"], np.iinfo(np.int64).max)))
            return pa.concat_tables(out) if out else pa.table({"query_id": pa.array([], pa.int64()), "vec_id": pa.array([], pa.int64()), "score": pa.array([], pa.int64())})

        return run

    out_of = "query_id bigint, vec_id bigint, score bigint"
    home = stage_table(groups.select("pivot", "part", "tree").groupBy("pivot", "part").cogroup(data.select("pivot", "part", "tree").groupBy("pivot", "part")).applyInArrow(visit(False), out_of), "home")
    by_rank = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    kth = home.withColumn("__r", F.row_number().over(by_rank)).where(F.col("__r") == k).select("query_id", F.col("score").alias("kth"))
    of_group = asked.select(F.col("vec_id").alias("query_id"), F.concat_ws("-", "pivot", "part").alias("group"))
    starts = of_group.join(kth, "query_id").groupBy("group").agg(F.collect_list(F.struct("query_id", "kth")).alias("pairs"), F.min("kth").alias("least"), F.count(F.lit(1)).alias("known"))  # a group is at most a block
    known = groups.join(starts, "group", "left").join(of_group.groupBy("group").agg(F.count(F.lit(1)).alias("members")), "group")
    known = known.withColumn("least", F.when(F.col("known") == F.col("members"), F.col("least")))

    summary = [(r["block"], np.array(r["centre"]), r["radius"]) for r in data.select("block", "centre", "radius").collect()]  # one row a block, without its vectors
    centres, radii = np.stack([s[1] for s in summary]), np.array([s[2] for s in summary])
    norms, blocks = np.sqrt((centres**2).sum(1)), [s[0] for s in summary]

    def choose(batches):
        for b in batches:
            g, block = [], []
            for name, centre, radius, least in zip(*(c.to_pylist() for c in b.columns)):
                a = np.array(centre)
                na = np.sqrt(a @ a)
                top = centres @ a + radius * norms + radii * na + radii * radius + 1e-9 * (na + radius) * (norms + radii) + 1e-9
                for i in np.flatnonzero((top >= (-np.inf if least is None else least)) & (np.array(blocks) != name)):
                    g.append(name)
                    block.append(blocks[i])
            yield pa.RecordBatch.from_arrays([pa.array(g, pa.string()), pa.array(block, pa.string())], names=["group", "block"])

    pairs = known.select("group", "centre", "radius", "least").mapInArrow(choose, "group string, block string")
    visits = pairs.join(known.select("group", "tree", "pairs"), "group").withColumn("chunk", F.pmod(F.xxhash64("group"), F.lit(-(-len(blocks) // GROUPS_A_TASK))))
    asked_of = visits.select(F.col("block").alias("host"), F.col("chunk").alias("turn")).distinct()
    hosts = asked_of.join(data.select(F.col("block").alias("host"), "tree"), "host")
    away = visits.select("block", "chunk", "tree", "pairs").groupBy("block", "chunk").cogroup(hosts.groupBy("host", "turn")).applyInArrow(visit(True), out_of)
    ranked = home.unionByName(away).withColumn("rank", F.row_number().over(by_rank)).where(F.col("rank") <= k)
    return ranked.select("query_id", F.col("rank").cast("int").alias("rank"), "vec_id", "score")
