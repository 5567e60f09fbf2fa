"""Exact top-k inner-product search with cover trees over queries and data.

The upper levels of the data's cover tree are shared by all tasks: a bounded sample gives centres that lie far apart, every
vector belongs to its nearest centre and, as in a cover tree, to the level that its distance from that centre names (powers of
two). A level of a centre is a group; groups are cut into blocks, and every block grows its own lower levels, a cover tree,
once. A query first searches one block near it, which gives it a k-th score to beat. Of a group of centre b and radius s no
product with a query a exceeds a.b + |a|s, so the query goes on only to groups that can still beat that score. Where queries
meet a block they are indexed by a cover tree too, and both trees are walked together: for a query node with centre a and
covering radius r and a data node with centre b and covering radius s, no product exceeds a.b + |a|s + |b|r + rs; the pair is
left as soon as that is under the worst k-th score of the node's queries. Points without a near neighbour are nodes of radius 0.
"""

from __future__ import annotations

import pickle

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from gridjoin.llm._common import parts, picked, stored, thinned

DATA_BLOCK, QUERY_SLICE = 4096, 1024
SAMPLE, CENTRES = 4096, 256  # vectors that centres are chosen from, and centres, at most
LEAF = 8  # nodes of so few points are not divided
LEVELS = 64
TREE = "dim int, grp int, sub int, tree binary"
HITS = "query_id long, vec_id long, score long"
WORK = "pairs long, left long, products long"


class Tree:
    """Cover tree in arrays. Node i holds points members[i], all within radius[i] of point centre[i]; its children are kids[i],
    and the points of loose[i] hang from it directly, as nodes of radius 0."""

    def __init__(self, points: np.ndarray):
        self.points = points
        self.lengths = np.sqrt(np.einsum("ij,ij->i", points, points))
        self.centre, self.radius, self.kids, self.loose, self.members = [], [], [], [], []
        if len(points):
            self._grow()

    def _distance(self, one: int, many: np.ndarray) -> np.ndarray:
        square = self.lengths[many] ** 2 + self.lengths[one] ** 2 - 2 * (self.points[many] @ self.points[one])
        return np.sqrt(np.maximum(square, 0)) + 1e-6 * (1 + self.lengths[one])

    def _add(self, centre: int, members: np.ndarray, radius: float) -> int:
        self.centre.append(centre)
        self.radius.append(radius)
        self.kids.append([])
        self.loose.append(members)
        self.members.append(members)
        return len(self.centre) - 1

    def _grow(self) -> None:
        """Halve the covering radius from level to level; centres of a level are farther apart than its radius."""
        every = np.arange(len(self.points))
        todo = [(self._add(0, every, float(self._distance(0, every).max())), every)]
        while todo:
            node, rest = todo.pop()
            if len(rest) <= LEAF or self.radius[node] < 1:  # components are whole numbers: under 1 all points are equal
                continue
            reach, loose, at = self.radius[node] / 2, [], self.centre[node]
            while len(rest):
                far = self._distance(at, rest)
                near = far <= reach
                near[rest == at] = True
                group = rest[near]
                if len(group) > 1:
                    kid = self._add(at, group, float(far[near].max()))
                    self.kids[node].append(kid)
                    todo.append((kid, group))
                else:
                    loose.append(at)
                rest = rest[~near]
                if len(rest):
                    at = int(rest[0])
            self.loose[node] = np.array(loose, np.int64)


class _Best:
    """The k best hits of each query, ties to the smaller id."""

    def __init__(self, queries: int, k: int, known: np.ndarray | None = None):
        self.k = k
        self.floor = np.full(queries, -np.inf) if known is None else known  # k-th scores found elsewhere
        self.score = np.full((queries, k), -np.inf)
        self.id = np.full((queries, k), np.iinfo(np.int64).max)

    def worst(self, rows: np.ndarray) -> np.ndarray:
        """Scores that a hit must reach to be among the k best."""
        return np.maximum(self.score[rows, -1], self.floor[rows])

    def add(self, rows: np.ndarray, scores: np.ndarray, ids: np.ndarray) -> None:
        worst = self.worst(rows)
        if scores.shape[1] > self.k:
            worst = np.maximum(worst, np.partition(scores, -self.k, axis=1)[:, -self.k])
        i, j = np.nonzero((scores >= worst[:, None]) & (scores > -np.inf))
        if not len(i):
            return
        touched = np.unique(i)
        row = np.concatenate([i, np.repeat(touched, self.k)])
        score = np.concatenate([scores[i, j], self.score[rows[touched]].ravel()])
        name = np.concatenate([ids[j], self.id[rows[touched]].ravel()])
        order = np.lexsort((name, -score, row))
        row, score, name = row[order], score[order], name[order]
        begin = np.searchsorted(row, touched)
        pick = (begin[:, None] + np.arange(self.k)).ravel()
        self.score[rows[touched]] = score[pick].reshape(-1, self.k)
        self.id[rows[touched]] = name[pick].reshape(-1, self.k)


def dual_search(query: Tree, data: Tree, query_ids: np.ndarray, data_ids: np.ndarray, k: int, known: np.ndarray | None = None) -> tuple[_Best, dict]:
    """Best k of data for each point of query except points of the same id; counts of node pairs met and left and of products
    of a query with a vector. known: for each query a score that its k-th hit is known to reach."""
    best, seen = _Best(len(query.points), k, known), {"pairs": 0, "left": 0, "products": 0}
    if not len(query.points) or not len(data.points):
        return best, seen

    def tops(q: int, centres: np.ndarray, radii: np.ndarray) -> np.ndarray:
        """Bounds for a query node with data nodes."""
        at, r, length = query.centre[q], query.radius[q], data.lengths[centres]
        top = data.points[centres] @ query.points[at] + query.lengths[at] * radii + length * r + r * radii
        return top + 1e-6 * (1 + np.abs(top))

    def meet(rows: np.ndarray, columns: np.ndarray) -> None:
        if len(rows) and len(columns):
            seen["products"] += len(rows) * len(columns)
            scores = query.points[rows] @ data.points[columns].T
            scores[query_ids[rows][:, None] == data_ids[columns][None, :]] = -np.inf
            best.add(rows, scores, data_ids[columns])

    def points(q: int, rows: np.ndarray, columns: np.ndarray) -> None:
        """A query node's points with data points: as nodes of radius 0 they are left if the query node cannot use them."""
        if not len(rows) or not len(columns):
            return
        if len(rows) > 1 and query.radius[q] < query.lengths[query.centre[q]]:  # a wider node bounds nothing
            seen["pairs"] += len(columns)
            keep = tops(q, columns, np.zeros(len(columns))) >= best.worst(rows).min()
            seen["left"] += int(len(columns) - keep.sum())
            columns = columns[keep]
        meet(rows, columns)

    todo = [(0, 0, float(tops(0, np.array([data.centre[0]]), np.array([data.radius[0]]))[0]))]
    while todo:
        q, d, top = todo.pop()
        seen["pairs"] += 1
        if top < best.worst(query.members[q]).min():
            seen["left"] += 1
            continue
        if query.kids[q] and query.radius[q] > data.radius[d]:
            todo += [(part, d, float(tops(part, np.array([data.centre[d]]), np.array([data.radius[d]]))[0])) for part in query.kids[q]]
            for at in range(0, len(query.loose[q]), 256):
                _lone(query, data, query.loose[q][at : at + 256], d, best, seen, meet)
            continue
        points(q, query.members[q], data.loose[d])
        if data.kids[d]:
            bound = tops(q, np.array([data.centre[n] for n in data.kids[d]]), np.array([data.radius[n] for n in data.kids[d]]))
            todo += [(q, data.kids[d][i], float(bound[i])) for i in np.argsort(bound, kind="stable")]
    return best, seen


def _lone(query: Tree, data: Tree, rows: np.ndarray, node: int, best: _Best, seen: dict, meet) -> None:
    """Queries that hang loose from a divided node, each a node of radius 0, walk down the data together; those that a data
    node's bound excludes go no further."""
    todo = [(node, rows)]
    while todo:
        d, rows = todo.pop()
        top = query.points[rows] @ data.points[data.centre[d]] + query.lengths[rows] * data.radius[d]
        keep = top + 1e-6 * (1 + np.abs(top)) >= best.worst(rows)
        seen["pairs"] += len(rows)
        seen["left"] += int(len(rows) - keep.sum())
        rows = rows[keep]
        if len(rows):
            meet(rows, data.loose[d])
            todo += [(kid, rows) for kid in data.kids[d]]


def centres_of(sample: np.ndarray, n: int) -> np.ndarray:
    """Up to n points of the sample, each the farthest from those before it."""
    chosen, far = [0], np.full(len(sample), np.inf)
    while len(chosen) < min(n, len(sample)):
        far = np.minimum(far, ((sample - sample[chosen[-1]]) ** 2).sum(1))
        nxt = int(far.argmax())
        if far[nxt] <= 0:
            break
        chosen.append(nxt)
    return sample[chosen]


def _whole(flat: pa.Array, dim: int) -> np.ndarray:
    return np.floor(256 * flat.flatten().to_numpy(zero_copy_only=False).astype(np.float64)).reshape(len(flat), dim)


def _vectors(column: pa.ChunkedArray | pa.Array) -> np.ndarray:
    rows = column.to_pylist()
    return np.frombuffer(b"".join(rows), np.float64).reshape(len(rows), -1)


def _assigned(centres: dict[int, np.ndarray]):
    """Vectors as whole numbers with the group that the nearest centre and the distance from it name."""

    def run(batches):
        for batch in batches:
            for dim in np.unique(batch.column("dim").to_numpy()).tolist():
                part = batch.filter(pa.array(batch.column("dim").to_numpy() == dim))
                points, at = _whole(part.column("vector"), dim), centres[dim]
                for a in range(0, len(points), 4096):
                    x = points[a : a + 4096]
                    square = np.maximum((x * x).sum(1)[:, None] + (at * at).sum(1)[None, :] - 2 * (x @ at.T), 0)
                    near = square.argmin(1)
                    far = np.sqrt(((x - at[near]) ** 2).sum(1))
                    level = np.clip(np.ceil(np.log2(np.maximum(far, 1))), 0, LEVELS - 1).astype(np.int64)
                    yield pa.RecordBatch.from_arrays([
                        part.column("vec_id").slice(a, len(x)), pa.array(np.full(len(x), dim, np.int32)), pa.array((near * LEVELS + level).astype(np.int32)),
                        pa.array(far), pa.array([v.tobytes() for v in x], pa.binary()),
                    ], ["vec_id", "dim", "grp", "far", "vector"])

    return run


def _plant(key: tuple[pa.Scalar, ...], rows: pa.Table) -> pa.Table:
    ids = rows.column("vec_id").to_numpy()
    order = np.argsort(ids, kind="stable")
    tree = Tree(_vectors(rows.column("vector"))[order])
    return pa.table({"dim": pa.array([key[0].as_py()], pa.int32()), "grp": pa.array([key[1].as_py()], pa.int32()), "sub": pa.array([key[2].as_py()], pa.int32()), "tree": pa.array([pickle.dumps((ids[order], tree), 5)], pa.binary())})


def _search(k: int, report: bool):
    """Queries dealt to a block meet its tree; report gives the work instead of the hits."""

    def run(queries: pa.Table, blocks: pa.Table) -> pa.Table:
        hits, work = [], {"pairs": 0, "left": 0, "products": 0}
        if queries.num_rows and blocks.num_rows:
            ids, known = queries.column("query_id").to_numpy(), queries.column("least").to_numpy()
            tree = Tree(_vectors(queries.column("vector")))
            for block in blocks.column("tree"):
                data_ids, data = pickle.loads(block.as_py())
                best, seen = dual_search(tree, data, ids, data_ids, k, known)
                hit = best.score > -np.inf
                hits.append((np.repeat(ids, k)[hit.ravel()], best.id[hit], best.score[hit].astype(np.int64)))
                work = {name: n + seen[name] for name, n in work.items()}
        if report:
            return pa.table({name: pa.array([n], pa.int64()) for name, n in work.items()})
        columns = [np.concatenate([h[i] for h in hits] or [np.zeros(0, np.int64)]) for i in range(3)]
        return pa.table({name: pa.array(c, pa.int64()) for name, c in zip(("query_id", "vec_id", "score"), columns)})

    return run


def _open_groups(centres: dict[int, np.ndarray], groups: dict[int, list[tuple[int, float, int]]]):
    """For each query the blocks of all groups that can hold a hit as good as its k-th so far, but the block it has searched."""

    def run(batches):
        for batch in batches:
            for dim in np.unique(batch.column("dim").to_numpy()).tolist():
                part = batch.filter(pa.array(batch.column("dim").to_numpy() == dim))
                points, least, home = _vectors(part.column("vector")), part.column("least").to_numpy(), part.column("home").to_numpy()
                ids = part.column("query_id").to_numpy()
                length = np.sqrt((points * points).sum(1))
                for grp, radius, subs in groups[dim]:
                    top = points @ centres[dim][grp // LEVELS] + length * radius
                    rows = np.flatnonzero(top + 1e-6 * (1 + np.abs(top)) >= least)
                    for sub in range(subs) if len(rows) else ():
                        own = rows[home[rows] != grp] if sub == 0 else rows
                        yield pa.RecordBatch.from_arrays([
                            pa.array(ids[own]), pa.array(np.full(len(own), dim, np.int32)), pa.array(np.full(len(own), grp, np.int32)), pa.array(np.full(len(own), sub, np.int32)),
                            pa.array(least[own]), pa.array([points[i].tobytes() for i in own], pa.binary()),
                        ], ["query_id", "dim", "grp", "sub", "least", "vector"])

    return run


ASKED = "query_id long, dim int, grp int, sub int, least double, vector binary"


def exact_topk(vectors: DataFrame, queries: DataFrame, k: int = 5) -> DataFrame:
    """vectors and queries (vec_id, embedding array<float or double>) -> query_id, rank (from 1), vec_id, score.

    Components are floor(256 * x) with x as double; the score is the integer inner product (exact while sums stay under
    2**53); a query's hits are its k best vectors of other ids and equal length (all, if fewer), ties to the smaller vec_id.
    Vectors that are null, empty, or hold null or non-finite components take no part, nor do rows without vec_id. If a
    query's id is repeated, the greatest of its vectors counts; repeated data rows stay. Empty tables give no rows; other
    columns are ignored. Centres come from at most SAMPLE vectors of each length, which bears on cost only.
    """
    return _searched(vectors, queries, k, False)


def topk_work(vectors: DataFrame, queries: DataFrame, k: int = 5) -> DataFrame:
    """One row: node pairs met and left inside blocks, products computed, and products that brute force computes."""
    return _searched(vectors, queries, k, True)


def _searched(vectors: DataFrame, queries: DataFrame, k: int, report: bool) -> DataFrame:
    spark = vectors.sparkSession

    def clean(df: DataFrame) -> DataFrame:
        df = picked(df, vec_id="long", embedding="array<double>").withColumnRenamed("embedding", "vector").where("vec_id is not null and vector is not null and size(vector) > 0")
        return df.where(F.forall("vector", lambda v: v.isNotNull() & ~F.isnan(v) & (F.abs(v) < float("inf")))).withColumn("dim", F.size("vector"))

    data, asked = clean(vectors), clean(queries).groupBy("vec_id").agg(F.max(F.struct("vector", "dim")).alias("v")).select("vec_id", "v.vector", "v.dim")
    sizes = {r.dim: r.n for r in data.groupBy("dim").agg(F.count("*").alias("n")).collect()}  # a row for each length of vector
    deal = F.xxhash64("vec_id", F.lit(7))
    centres = {}
    for dim, n in sizes.items():
        some = thinned(data.where(F.col("dim") == dim), deal, SAMPLE).orderBy(deal, "vector").limit(SAMPLE).select("vector").collect()
        centres[dim] = centres_of(np.floor(256 * np.array([r.vector for r in some])), min(CENTRES, max(2, int(n**0.5) // 8)))
    if not sizes:
        return spark.createDataFrame([], WORK + ", brute long" if report else "query_id long, rank int, vec_id long, score long")
    here = "vec_id long, dim int, grp int, far double, vector binary"
    dealt = stored(data.mapInArrow(_assigned(centres), here))
    stats = dealt.groupBy("dim", "grp").agg(F.count("*").alias("n"), F.max("far").alias("far")).collect()  # at most CENTRES * LEVELS rows for each length
    groups = {dim: [(r.grp, r.far, parts(r.n, DATA_BLOCK)) for r in stats if r.dim == dim] for dim in sizes}
    subs = F.coalesce(F.element_at(F.create_map(*(x for dim, gs in groups.items() for g, _, m in gs if m > 1 for x in (F.lit(dim * CENTRES * LEVELS + g), F.lit(m))), F.lit(-1), F.lit(1)), F.col("dim") * (CENTRES * LEVELS) + F.col("grp")), F.lit(1))
    grown = stored(dealt.withColumn("sub", F.pmod(F.xxhash64("vec_id", F.lit(5)), subs).cast("int")).groupBy("dim", "grp", "sub").applyInArrow(_plant, TREE))

    # Each query starts with a block near it: the smallest level of its centre that holds more than k vectors, or the fullest.
    first = {}
    for r in sorted(stats, key=lambda r: (r.dim, r.grp)):
        at = (r.dim, r.grp // LEVELS)
        if at not in first or (first[at][1] <= k < r.n) or (first[at][1] <= k and r.n > first[at][1]):
            first[at] = (r.grp, r.n)
    home = F.element_at(F.create_map(*(x for (dim, c), (g, _) in first.items() for x in (F.lit(dim * CENTRES + c), F.lit(g)))), F.col("dim") * CENTRES + F.expr(f"grp div {LEVELS}").cast("int"))
    fallback = F.coalesce(home, F.element_at(F.create_map(*(x for dim in sizes for x in (F.lit(dim), F.lit(max(groups[dim], key=lambda g: g[2])[0])))), F.col("dim")))
    wanted = stored(asked.where(F.col("dim").isin(*sizes)).mapInArrow(_assigned(centres), here).select(F.col("vec_id").alias("query_id"), "dim", fallback.alias("home"), "vector"))
    slices = parts(wanted.count(), QUERY_SLICE)

    seeds = wanted.select("query_id", "dim", F.col("home").alias("grp"), F.lit(0).alias("sub"), F.lit(float("-inf")).alias("least"), "vector")
    near = stored(_met(seeds, grown, slices, k, False))
    least = near.groupBy("query_id").agg(F.slice(F.sort_array(F.collect_list("score"), False), k, 1)[0].cast("double").alias("least"))  # a query has at most k hits in its first block
    going = wanted.join(least, "query_id", "left").withColumn("least", F.coalesce("least", F.lit(float("-inf"))))
    asks = stored(going.mapInArrow(_open_groups(centres, groups), ASKED))
    if report:
        per = wanted.groupBy("dim").agg(F.count("*").alias("q")).collect()
        brute = sum(r.q * sizes[r.dim] for r in per)
        return _met(seeds, grown, slices, k, True).unionByName(_met(asks, grown, slices, k, True)).agg(*(F.sum(c).alias(c) for c in ("pairs", "left", "products"))).withColumn("brute", F.lit(brute).cast("long"))
    order = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    hits = near.unionByName(_met(asks, grown, slices, k, False))
    return hits.withColumn("rank", F.row_number().over(order)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _met(asks: DataFrame, grown: DataFrame, slices: int, k: int, report: bool) -> DataFrame:
    """Hits of queries in the blocks they are dealt to; a block's tree is sent once for each slice of queries that wants it."""
    keys, names = ["dim", "grp", "sub", "slice"], ["at_dim", "at_grp", "at_sub", "at_slice"]
    asks = asks.withColumn("slice", F.pmod(F.xxhash64("query_id", F.lit(3)), F.lit(slices)).cast("int"))
    at = asks.select(*keys).distinct().toDF(*names)
    blocks = grown.join(at, [F.col(a) == F.col(b) for a, b in zip(keys[:3], names)]).select(*names, "tree")
    return asks.groupBy(*keys).cogroup(blocks.groupBy(*names)).applyInArrow(_search(k, report), WORK if report else HITS)
