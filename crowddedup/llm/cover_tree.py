"""Exact top-k inner products by dual-tree search over cover trees.

Components become integers first, so scores are exact and ties are decided by the smaller id. Both the
candidates of a block and the queries of a group are indexed by a cover tree: every node has a centre and
a covering radius, children's centres are more than half the parent's radius apart, and a child's radius is
at most half its parent's. Points that no child covers, or whose child would hold fewer than ``LEAST``
points, stay in a leaf of their own below the node, under the node's centre and radius. For a query node
(centre p, radius r) and a candidate node (centre c, radius s) no inner product exceeds

    p.c + r |c| + s |p| + r s

so a pair of nodes is dropped when this is below the worst k-th score that any query of the group still
holds. Pairs are visited best bound first, which raises those scores early; pairs of leaves are scored
by one matrix product.

Queries are packed into groups of at most ``group_rows`` vectors by the executors, in the shared working
folder. The candidates are read once: a task indexes a shelf of up to ``shelf_rows`` of its rows in blocks
of ``block_rows``, then reads one group after the other from the folder and searches the shelf's trees. So
a task holds one shelf and one group, the driver holds neither, and every shelf returns k rows a query at
most; of these the best k of a query are taken with a limit before the shuffle and one behind it.

Defined cases: vectors that are null or hold null or non-finite components take no part; vectors of
unequal length are compared over the shorter one's components, the rest counting as zero; repeated ids
are rows of their own, a query never meets rows of its own id; fewer than k candidates give fewer rows;
an empty table gives an empty result; further columns are ignored. Sums that could leave 64 bits are
computed in Python's integers and clipped to the range of a long.
"""

from __future__ import annotations

import heapq
from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
import pyarrow.parquet as pq
from pyarrow.fs import FileSelector, FileSystem
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from crowddedup.plans.scratch import fresh_path

LEAF = 64
#: Fewer points than this are no child of their own.
LEAST = 8
#: Queries whose scores with one leaf are held at once.
SCORED = 256
#: Inner products are exact in doubles below this.
EXACT = 2.0**53


@dataclass
class Node:
    centre: np.ndarray
    radius: float
    norm: float
    rows: np.ndarray | None  # a leaf's rows
    children: list[Node] = field(default_factory=list)


def build(points: np.ndarray, leaf: int = LEAF) -> Node:
    """A cover tree of all rows of ``points`` (doubles), built from the top by greedy covers."""
    squares = np.einsum("ij,ij->i", points, points)
    # whole numbers whose squares are exact: distances by one product of a matrix and a vector
    exact = len(points) and squares.max() < EXACT / 8 and (points == np.floor(points)).all()
    return _node(points, squares if exact else None, np.arange(len(points)), 0, None, leaf)


def _distances(mine: np.ndarray, squares: np.ndarray | None, centre: np.ndarray) -> np.ndarray:
    if squares is not None:
        return np.sqrt(squares + centre @ centre - 2 * (mine @ centre))
    gap = mine - centre
    return np.sqrt(np.einsum("ij,ij->i", gap, gap))


def _node(points: np.ndarray, squares: np.ndarray | None, rows: np.ndarray, centre: int, away: np.ndarray | None, leaf: int) -> Node:
    mine, own = points[rows], None if squares is None else squares[rows]
    away = _distances(mine, own, points[centre]) if away is None else away
    radius = float(away.max()) if len(rows) else 0.0
    at = points[centre]
    node = Node(at, radius * (1 + 1e-9), float(np.sqrt(at @ at)), None)
    if len(rows) <= leaf or radius == 0 or radius == np.inf:  # squares that overflow tell no distances
        node.rows = rows
        return node
    # greedy cover: the point farthest from all centres becomes the next one, until all are within half or
    # children would be too small on average; what is not covered then stays here
    nearest, owner, centres = away.copy(), np.zeros(len(rows), np.int64), [centre]
    while nearest.max() > radius / 2 and len(centres) < len(rows) // LEAST:
        new = int(np.argmax(nearest))
        d = _distances(mine, own, mine[new])
        closer = d < nearest
        nearest[closer], owner[closer] = d[closer], len(centres)
        centres.append(int(rows[new]))
    size = np.bincount(owner[nearest <= radius / 2], minlength=len(centres))
    inside = (nearest <= radius / 2) & (size[owner] >= LEAST)
    for k in np.flatnonzero(size >= LEAST):
        of_k = inside & (owner == k)
        node.children.append(_node(points, squares, rows[of_k], centres[k], nearest[of_k], leaf))
    if not node.children:
        node.rows = rows
    elif not inside.all():
        node.children.append(Node(at, node.radius, node.norm, rows[~inside]))
    return node


class Group:
    """A group of queries with their k best candidates so far."""

    def __init__(self, ids: np.ndarray, points: np.ndarray, k: int):
        self.ids, self.points, self.k = ids, points, k
        self.tree = build(points) if len(ids) else None
        self.best: list[list[tuple]] = [[] for _ in ids]  # heaps of (score, -vec_id)
        self.worst = np.full(len(ids), -np.inf)

    def search(self, ids: np.ndarray, points: np.ndarray, tree: Node, exact=None) -> None:
        """Offer a block of candidates to every query of the group."""
        heap = [(-self._bound(self.tree, tree), 0, self.tree, tree)]
        n = 0
        while heap:
            bound, _, q, c = heapq.heappop(heap)
            # the bound is rounded up a little, so that ties are never lost
            if -bound < self._floor(q):
                continue
            if q.rows is not None and c.rows is not None:
                for at in range(0, len(q.rows), SCORED):
                    self._score(q.rows[at : at + SCORED], c.rows, ids, points, exact)
                continue
            split_q = c.rows is not None or (q.rows is None and q.radius > c.radius)
            for child in q.children if split_q else c.children:
                pair = (child, c) if split_q else (q, child)
                b = self._bound(*pair)
                if b >= self._floor(pair[0]):
                    n += 1
                    heapq.heappush(heap, (-b, n, *pair))

    @staticmethod
    def _bound(q: Node, c: Node) -> float:
        b = float(q.centre @ c.centre) + q.radius * c.norm + c.radius * q.norm + q.radius * c.radius
        # an infinite radius times a zero norm or radius bounds nothing
        return np.inf if np.isnan(b) else b + abs(b) * 1e-9 + 1e-6

    def _floor(self, q: Node) -> float:
        """The worst k-th score among the node's queries."""
        if q.rows is not None:
            return float(self.worst[q.rows].min())
        return min(self._floor(x) for x in q.children)

    def _score(self, mine: np.ndarray, theirs: np.ndarray, ids: np.ndarray, points: np.ndarray, exact) -> None:
        scores = self.points[mine] @ points[theirs].T if exact is None else exact(mine, theirs)
        names = ids[theirs]
        for i, row in zip(mine, scores, strict=True):
            good = names != self.ids[i]
            least = float(self.worst[i])
            if exact is None and good.sum() > self.k:  # what the leaf's own k best rule out, ties kept
                least = max(least, float(np.partition(row[good], -self.k)[-self.k]))
            for j in np.flatnonzero(good & (row >= least)):
                other = int(names[j])
                entry, kept = (int(row[j]), -other), self.best[i]
                if len(kept) < self.k:
                    heapq.heappush(kept, entry)
                elif entry > kept[0]:
                    heapq.heapreplace(kept, entry)
                if len(kept) == self.k:
                    self.worst[i] = _not_above(kept[0][0])


def integer_rows(column: pa.Array, scale: float) -> tuple[np.ndarray, list[np.ndarray]]:
    """Positions of the usable vectors, and floor(scale * x) of each as doubles."""
    kept, out = [], []
    for i, v in enumerate(column):
        if v.is_valid and not v.values.null_count:
            x = v.values.to_numpy(zero_copy_only=False).astype(np.float64)
            x = np.floor(scale * x) if np.isfinite(x).all() else x
            if np.isfinite(x).all():
                kept.append(i)
                out.append(x)
    return np.array(kept, np.int64), out


def _matrix(rows: list[np.ndarray], width: int) -> np.ndarray:
    out = np.zeros((len(rows), width))
    for i, r in enumerate(rows):
        out[i, : len(r)] = r[:width]
    return out


def top_k(
    vectors: DataFrame, query_of, k: int = 10, scale: float = 1024.0, block_rows: int = 4096, group_rows: int = 8192, shelf_rows: int = 65_536, id_col: str = "vec_id", vector_col: str = "embedding"
) -> DataFrame:
    """``query_id, rank, vec_id, score``: the k best other rows of every row for which ``query_of`` holds."""
    rows = vectors.where(F.col(id_col).isNotNull()).select(F.col(id_col).cast("bigint").alias("id"), F.col(vector_col).alias("v"))
    folder = _write_groups(rows.where(query_of), scale, group_rows)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held_ids, held = [], []

        def searched() -> Iterator[pa.RecordBatch]:
            width = max(len(r) for r in held)
            blocks = []
            for i in range(0, len(held), block_rows):
                ids, points = np.array(held_ids[i : i + block_rows], np.int64), _matrix(held[i : i + block_rows], width)
                blocks.append((ids, points, None if _largest(points) ** 2 * max(width, 1) >= EXACT else build(points)))
            held.clear()
            held_ids.clear()
            for q_ids, q_rows in _read_groups(folder):
                wide = max(width, max((len(r) for r in q_rows), default=0))
                group = Group(q_ids, _matrix(q_rows, wide), k)
                for ids, points, tree in blocks:
                    safe = _largest(group.points) * _largest(points) * max(wide, 1) < EXACT
                    if points.shape[1] < wide:
                        points = np.pad(points, ((0, 0), (0, wide - points.shape[1])))
                        tree = build(points) if safe else None
                    elif safe and tree is None:
                        tree = build(points)
                    group.search(ids, points, tree if safe else _one_leaf(points), None if safe else _in_integers(group.points, points))
                found = [(int(q), max(-(2**63), min(2**63 - 1, s)), -o) for q, kept in zip(q_ids, group.best, strict=True) for s, o in kept]
                yield pa.RecordBatch.from_pydict({c: pa.array([f[i] for f in found], pa.int64()) for i, c in enumerate(("query_id", "score", "vec_id"))})

        for batch in batches:
            kept, vecs = integer_rows(batch.column("v"), scale)
            for i, v in zip(batch.column("id").take(pa.array(kept)).to_pylist(), vecs, strict=True):
                held_ids.append(i)
                held.append(v)
                if len(held) == shelf_rows:
                    yield from searched()
        if held:
            yield from searched()

    best = Window.partitionBy("query_id").orderBy(F.desc("score"), "vec_id")
    found = rows.mapInArrow(run, "query_id bigint, score bigint, vec_id bigint")
    return found.withColumn("rank", F.row_number().over(best)).where(F.col("rank") <= k).select("query_id", "rank", "vec_id", "score")


def _largest(points: np.ndarray) -> float:
    return float(np.abs(points).max(initial=0))


_GROUP_ARROW = pa.schema([("id", pa.int64()), ("v", pa.list_(pa.float64()))])


def _write_groups(queries: DataFrame, scale: float, group_rows: int) -> str:
    """Usable query vectors as files of at most ``group_rows`` rows below the shared folder, which is returned.

    Few query rows come from many partitions, so they are dealt into whole groups first. A file is
    complete before it gets its name, and the name is the part's number: a repeated task writes it again.
    """
    spark = queries.sparkSession
    folder = fresh_path(spark, "query-groups")
    parts = max(1, -(-queries.count() // group_rows))

    def write(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        from pyspark import TaskContext

        task = TaskContext.get()
        ids, held, n = [], [], 0

        def done(n: int) -> None:
            fs, root = FileSystem.from_uri(folder)
            fs.create_dir(root, recursive=True)
            name = f"{root}/part-{task.partitionId():06d}-{n:06d}.parquet"
            with fs.open_output_stream(f"{name}.{task.taskAttemptId()}.open") as out:
                pq.write_table(pa.table([pa.array(ids, pa.int64()), pa.array(held, pa.list_(pa.float64()))], schema=_GROUP_ARROW), out)
            fs.move(f"{name}.{task.taskAttemptId()}.open", name)

        for batch in batches:
            kept, vecs = integer_rows(batch.column("v"), scale)
            for i, v in zip(batch.column("id").take(pa.array(kept)).to_pylist(), vecs, strict=True):
                ids.append(i)
                held.append(v)
                if len(ids) == group_rows:
                    done(n)
                    ids, held, n = [], [], n + 1
        if ids:
            done(n)
            n += 1
        yield pa.RecordBatch.from_pydict({"files": pa.array([n], pa.int64())})

    queries.repartition(parts).mapInArrow(write, "files bigint").agg(F.sum("files")).first()
    return folder


def _read_groups(folder: str) -> Iterator[tuple[np.ndarray, list[np.ndarray]]]:
    """The query groups, one after the other."""
    fs, root = FileSystem.from_uri(folder)
    for info in sorted(fs.get_file_info(FileSelector(root, allow_not_found=True)), key=lambda f: f.path):
        if info.path.endswith(".parquet"):
            with fs.open_input_file(info.path) as source:
                table = pq.read_table(source).combine_chunks()
            column = table.column("v").combine_chunks()
            yield table.column("id").to_numpy(), [v.values.to_numpy(zero_copy_only=False) for v in column]


def _not_above(score: int) -> float:
    """The largest double that is at most ``score``."""
    try:
        near = float(score)
    except OverflowError:
        return -np.inf if score < 0 else float(np.finfo(np.float64).max)
    return near if near <= score else float(np.nextafter(near, -np.inf))


def _one_leaf(points: np.ndarray) -> Node:
    return Node(np.zeros(points.shape[1]), np.inf, 0.0, np.arange(len(points)))


def _in_integers(queries: np.ndarray, points: np.ndarray):
    whole = lambda m: [[int(x) for x in r] for r in m.tolist()]

    def scores(mine: np.ndarray, theirs: np.ndarray) -> np.ndarray:
        q, p = whole(queries[mine]), whole(points[theirs])
        return np.array([[sum(a * b for a, b in zip(x, y, strict=True)) for y in p] for x in q], object)

    return scores
