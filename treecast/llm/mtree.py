"""Exact top-k by inner product, by best-first search in M-trees.

Largest inner product is turned into least distance: every vector gets one more component, sqrt(R - |x|^2), with R the
largest squared norm of all, and a query gets 0 there; then |q - x|^2 = |q|^2 + R - 2 q.x, so near means high. R is
global, so distances mean the same in every tree.

The rows go to the nearest of some routing objects, a bounded number that are chosen far from each other in the sample
below; a cell with many rows is cut into slices, so that every part has a bounded number of rows. A cell's covering
radius is taken over all its rows. A part bulk-loads its M-tree: nodes are pages of a bounded number of entries, each
with its routing object, covering radius and distance to the parent's routing object. The stated queries are put
together by their own nearest routing object, in blocks of a bounded number, and go to the parts whose covering radius
doesn't rule them out; a part's rows are sent only to the blocks that ask for them. A query's search opens the page with
the least lower bound first and ends when no page can hold anything better than its k-th result. By the triangle inequality |d(q, parent) - d(entry,
parent)| less the radius bounds an entry's distance from below, so most entries need no distance of their own. The
score of a row that gets through is its inner product in whole numbers, which is exact; bounds are widened by more than
the rounding of floats. The parts' results are merged to the k best of each query.

A query also brings the k-th score that it has reached among a bounded sample of rows, which lets every part stop
early. Defined cases: vectors that are null, empty of components other than the commonest length, or hold null or
non-finite components take no part; ties go to the smaller id; repeated ids are candidates each by itself, but no row
is a candidate for a query of its own id; fewer candidates than k give all of them; an empty table gives an empty
result.
"""

from __future__ import annotations

import heapq
from collections.abc import Callable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.window import Window

from treecast.llm import common

#: Entries of a page, rows of a part, queries of a block: bounds at any size of the input.
PAGE, PART, BLOCK = 512, 20_000, 2_000
#: Rows of the sample that gives queries a first k-th score.
SAMPLE = 2_000
#: Share of a distance by which bounds are widened, far above the rounding of double precision.
SLACK = 1e-9


class Tree:
    """An M-tree over the rows of x (whole numbers), bulk-loaded."""

    def __init__(self, x: np.ndarray, ids: np.ndarray, reach: int, page: int = PAGE) -> None:
        self.x, self.ids, self.page = x.astype(np.float64), ids, page  # whole numbers of this size are exact as floats
        rest = np.sqrt(np.maximum(reach - (x * x).sum(axis=1), 0.0))
        self.points = np.concatenate([x.astype(np.float64), rest[:, None]], axis=1)
        #: For each node: centre, radius, children (nodes) or rows, and their distances to the centre.
        self.centre: list[np.ndarray] = []
        self.radius: list[float] = []
        self.kids: list[np.ndarray] = []
        self.leaf: list[bool] = []
        self.apart: list[np.ndarray] = []
        #: What a search reads of a page: whole-number vectors and ids of a leaf, or centres and radii of children.
        self.pages: list[tuple[np.ndarray, np.ndarray]] = []
        self.rng = np.random.default_rng(7)
        self.root = self._load(np.arange(len(x))) if len(x) else -1

    def _load(self, rows: np.ndarray) -> int:
        """The node of these rows: a leaf page, or a page of nodes around routing objects chosen far from each other."""
        if len(rows) <= self.page:
            return self._node(self.points[rows].mean(axis=0), rows, True)
        n = int(min(64, max(2, -(-len(rows) // (self.page // 2)))))
        tried = self.points[self.rng.choice(rows, min(len(rows), 4 * n), replace=False)]
        picked = [0]
        nearest = ((tried - tried[0]) ** 2).sum(axis=1)
        while len(picked) < n:
            far = int(nearest.argmax())
            if nearest[far] <= 0:
                break
            picked.append(far)
            nearest = np.minimum(nearest, ((tried - tried[far]) ** 2).sum(axis=1))
        pivots = tried[picked]
        own = _squares(self.points[rows], pivots).argmin(axis=1)
        groups = [g for k in range(len(pivots)) if len(g := rows[own == k])]
        if len(groups) == 1:  # rows that are all alike: even slices
            groups = np.array_split(rows, n)
        kids = np.array([self._load(g) for g in groups])
        return self._node(np.mean([self.centre[k] for k in kids], axis=0), kids, False)

    def _node(self, centre: np.ndarray, kids: np.ndarray, leaf: bool) -> int:
        spots = self.points[kids] if leaf else np.array([self.centre[k] for k in kids])
        apart = np.sqrt(_squares(spots, centre[None])[:, 0])
        self.centre.append(centre)
        self.radius.append(float((apart + (0.0 if leaf else np.array([self.radius[k] for k in kids]))).max()))
        self.kids.append(kids)
        self.leaf.append(leaf)
        self.apart.append(apart)
        self.pages.append((self.x[kids], self.ids[kids]) if leaf else (spots, np.array([self.radius[k] for k in kids])))
        return len(self.centre) - 1

    def search(self, q: np.ndarray, own: int, k: int, floor: int | None) -> list[tuple[int, int]]:
        """(score, id) of the k best rows but those of the query's own id, best first; those under `floor` may lack."""
        if self.root < 0:
            return []
        asked = q.astype(np.float64)
        wide = np.append(asked, 0.0)
        norm = float((q * q).sum())
        reach = self.points[0] @ self.points[0]
        limit = lambda score: np.sqrt(max(norm + reach - 2.0 * score, 0.0)) * (1 + SLACK) + SLACK
        best: list[tuple[int, int]] = []  # (score, -id): the least is the worst
        top = limit(floor) if floor is not None else np.inf
        away = float(np.sqrt(((self.centre[self.root] - wide) ** 2).sum()))
        heap = [(max(0.0, away - self.radius[self.root]), self.root, away)]
        while heap:
            bound, node, away = heapq.heappop(heap)
            if bound > top:
                break
            kids, apart = self.kids[node], self.apart[node]
            if self.leaf[node]:
                x, ids = self.pages[node]
                near = np.abs(away - apart) <= top * (1 + SLACK) + SLACK
                if not near.all():
                    x, ids = x[near], ids[near]
                scores = x @ asked
                if len(best) == k:
                    fine = scores >= best[0][0]
                    ids, scores = ids[fine], scores[fine]
                elif floor is not None:
                    fine = scores >= floor
                    ids, scores = ids[fine], scores[fine]
                if len(ids) > 2 * k:  # no more than k of a page can matter, besides ties and the query's own rows
                    keep = k + int((ids == own).sum())
                    fine = scores >= np.partition(scores, -min(keep, len(scores)))[-min(keep, len(scores))]
                    ids, scores = ids[fine], scores[fine]
                for score, i in zip(scores.tolist(), ids.tolist(), strict=True):
                    if i != own:
                        if len(best) < k:
                            heapq.heappush(best, (score, -i))
                        elif (score, -i) > best[0]:
                            heapq.heapreplace(best, (score, -i))
                if len(best) == k:
                    top = min(top, limit(best[0][0]))
            else:
                spots, radii = self.pages[node]
                near = np.abs(away - apart) - radii <= top * (1 + SLACK) + SLACK
                if near.any():
                    if not near.all():
                        spots, radii, kids = spots[near], radii[near], kids[near]
                    gaps = spots - wide
                    far = np.sqrt(np.einsum("ij,ij->i", gaps, gaps))
                    bounds = np.maximum(0.0, far - radii)
                    fine = bounds <= top
                    for b, c, f in zip(bounds[fine].tolist(), kids[fine].tolist(), far[fine].tolist(), strict=True):
                        heapq.heappush(heap, (b, c, f))
        return [(int(score), -i) for score, i in sorted(best, key=lambda r: (-r[0], -r[1]))]


def _squares(a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Squared distances, row by row in exact differences where there is one b."""
    if len(b) == 1:
        return ((a - b) ** 2).sum(axis=1)[:, None]
    return np.maximum((a * a).sum(axis=1)[:, None] + (b * b).sum(axis=1)[None] - 2 * a @ b.T, 0.0)


def _far_apart(points: np.ndarray, n: int) -> np.ndarray:
    """Up to n of the points, each the one farthest from those before it; fewer if the rest repeat them."""
    picked = [0]
    nearest = ((points - points[0]) ** 2).sum(axis=1)
    while len(picked) < min(n, len(points)) and nearest.max() > 0:
        picked.append(int(nearest.argmax()))
        nearest = np.minimum(nearest, ((points - points[picked[-1]]) ** 2).sum(axis=1))
    return points[picked]


def _vectors(column: pa.ChunkedArray) -> np.ndarray:
    column = column.combine_chunks() if isinstance(column, pa.ChunkedArray) else column
    if not len(column):
        return np.empty((0, 0), np.int64)
    return column.flatten().to_numpy(zero_copy_only=False).astype(np.int64).reshape(len(column), -1)


def whole_numbers(df: DataFrame, id_col: str = "vec_id", vec_col: str = "embedding", scale: int = 64) -> DataFrame:
    """id and vec, each component as floor(scale * x): the rows that take part."""
    fine = f"`{vec_col}` IS NOT NULL AND size(`{vec_col}`) > 0 AND forall(`{vec_col}`, v -> v IS NOT NULL AND NOT isnan(v) AND abs(v) < double('infinity'))"
    rows = df.select(F.col(id_col).cast("long").alias("id"), F.col(vec_col).alias("vec0")).filter(fine.replace(f"`{vec_col}`", "vec0") + " AND id IS NOT NULL")
    return rows.select("id", F.expr(f"transform(vec0, v -> cast(floor({scale} * cast(v AS double)) AS bigint))").alias("vec"))


def top_k(df: DataFrame, queries: DataFrame, k: int) -> DataFrame:
    """query_id, rank, vec_id, score. df and queries: id and vec (see whole_numbers)."""
    spark = df.sparkSession
    sizes = df.groupBy(F.size("vec").alias("d")).count().orderBy(F.desc("count"), "d").first()
    if sizes is None:
        return spark.createDataFrame([], "query_id long, rank int, vec_id long, score long")
    df, queries = df.filter(F.size("vec") == sizes["d"]), queries.filter(F.size("vec") == sizes["d"])
    reach = df.agg(F.max(F.expr("aggregate(vec, 0L, (a, v) -> a + v * v)"))).first()[0]
    # Any rows will do for a first k-th score and for routing objects: those of least hash, a bounded number.
    sample = df.orderBy(F.xxhash64("id"), "id").limit(SAMPLE).toArrow()
    tried, tried_ids = _vectors(sample["vec"]).astype(np.float64), sample["id"].to_numpy()
    wide = lambda x: np.concatenate([x, np.sqrt(np.maximum(reach - (x * x).sum(axis=1), 0.0))[:, None]], axis=1)
    pivots = _far_apart(wide(tried), -(-sizes["count"] // PART))

    def routed(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            if batch.num_rows:
                points = wide(_vectors(batch.column(1)).astype(np.float64))
                cell = _squares(points, pivots).argmin(axis=1)
                away = np.sqrt(((points - pivots[cell]) ** 2).sum(axis=1))
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(cell.astype(np.int32)), pa.array(away)], names=["id", "vec", "cell", "away"])

    dealt = common.cut(df.select("id", "vec").mapInArrow(routed, "id long, vec array<long>, cell int, away double"), "mtree-rows")
    # A row for each routing object, so no more than the sample has.
    cells = {r["cell"]: r for r in dealt.groupBy("cell").agg(F.count("*").alias("n"), F.max("away").alias("radius")).collect()}
    radius = np.array([cells[c]["radius"] if c in cells else -np.inf for c in range(len(pivots))])
    slices = [-(-cells[c]["n"] // PART) if c in cells else 0 for c in range(len(pivots))]

    def ask(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """First k-th scores, the nearest routing object, and the cells that may hold anything better."""
        for batch in batches:
            ids, q = batch.column(0).to_numpy(), _vectors(batch.column(1)).astype(np.float64)
            floors, own, opened = [], [], []
            for i, v in zip(ids.tolist(), q, strict=True):
                scores = (tried @ v)[tried_ids != i]
                floor = int(np.partition(scores, -k)[-k]) if len(scores) >= k else None
                away = np.sqrt(((pivots - np.append(v, 0.0)) ** 2).sum(axis=1))
                top = np.inf if floor is None else np.sqrt(max(float(v @ v) + reach - 2.0 * floor, 0.0))
                floors.append(floor)
                own.append(int(away.argmin()))
                opened.append(np.flatnonzero((away - radius) * (1 - SLACK) <= top * (1 + SLACK) + SLACK).tolist())
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(floors, pa.int64()), pa.array(own, pa.int32()), pa.array(opened, pa.list_(pa.int32()))], names=["id", "vec", "floor", "own", "opened"])

    def search(number: tuple, rows: pa.Table, asked: pa.Table) -> pa.Table:
        tree = Tree(_vectors(rows["vec"]), rows["id"].to_numpy(), reach)
        out: list[tuple[int, int, int]] = []
        if asked.num_rows and rows.num_rows:
            for i, q, floor in zip(asked["id"].to_pylist(), _vectors(asked["vec"]), asked["floor"].to_pylist(), strict=True):
                out += [(i, v, s) for s, v in tree.search(q, i, k, floor)]
        a, b, c = zip(*out, strict=True) if out else ((), (), ())
        return pa.table({"query_id": pa.array(a, pa.int64()), "vec_id": pa.array(b, pa.int64()), "score": pa.array(c, pa.int64())})

    asked = common.cut(queries.select("id", "vec").mapInArrow(ask, "id long, vec array<long>, floor long, own int, opened array<int>"), "mtree-queries")
    blocks = {r["own"]: -(-r["count"] // BLOCK) for r in asked.groupBy("own").count().collect()}
    number = lambda seed, n: F.pmod(F.xxhash64("id", F.lit(seed)), n).cast("int")
    of = lambda counts: F.array(*(F.lit(max(1, n)) for n in counts))
    dealt = dealt.withColumn("slice", number(1, F.get(of(slices), F.col("cell"))))
    asked = asked.withColumn("block", number(2, F.get(of([blocks.get(c, 0) for c in range(len(pivots))]), F.col("own"))))
    asked = asked.withColumn("cell", F.explode("opened")).withColumn("slice", F.explode(F.sequence(F.lit(0), F.get(of(slices), F.col("cell")) - 1)))
    part = ["cell", "slice", "own", "block"]
    pairs = asked.select(*(F.col(c).alias(f"to_{c}") for c in part)).distinct()
    rows = dealt.join(pairs, F.expr("cell = to_cell AND slice = to_slice")).select("id", "vec", *(F.col(f"to_{c}").alias(c) for c in part))
    found = rows.groupBy(*part).cogroup(asked.select("id", "vec", "floor", *part).groupBy(*part)).applyInArrow(search, "query_id long, vec_id long, score long")
    by = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    return found.withColumn("rank", F.row_number().over(by)).filter(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")
