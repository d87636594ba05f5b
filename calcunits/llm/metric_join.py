"""Near-duplicate vectors by an exact metric range join.

Unit vectors with cosine >= c are those within the Euclidean distance sqrt(2 - 2c). Pivots partition the vectors of a
label into cells. A vector must also visit each later cell from which the plane between the two pivots separates it by at
most that distance, so that two vectors meet once, in the later one of their cells. Vectors in many dimensions visit most
cells; they go there in rounds of a bounded size, so that the disk holds one round however many visits there are.
"""

from __future__ import annotations

from collections.abc import Iterator
from functools import reduce
from itertools import pairwise

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import components, cut, settled, table

#: Vectors that a cell holds in small tables, pivots at most, and vectors that a task holds at most (the others pass by); larger cells are joined part by part.
CELL, MAX_PIVOTS, SLICE = 2000, 1024, 1 << 16
#: Components of the vectors that a task holds at most, and cells that a table should have at least where they are not too small for it.
HELD, CELLS = 1 << 22, 64
#: A round sends so many times the components of all vectors, or so many components in small tables.
ROUND, LEAST_ROUND = 1.0, 1 << 25
#: Dimensions of the projection that pairs are looked at in first, and sizes of a tile of pairs.
SKETCH, TILE, WIDE = 15, 512, 4096


def _raw(column: pa.ListArray, dim: int) -> np.ndarray:
    return column.flatten().to_numpy(zero_copy_only=False).reshape(-1, dim)


def _unit(rows: np.ndarray) -> np.ndarray:
    x = np.asarray(rows, dtype=np.float64)
    return x / np.sqrt((x * x).sum(1, keepdims=True))


def _visits(x: np.ndarray, pivots: np.ndarray, reach: float) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(vector, cell, home): the home cell of each unit vector and the later cells that may hold a vector within ``reach``."""
    near = x @ pivots.T
    own = near.argmax(1)
    apart = np.sqrt(np.maximum(0, 2 - 2 * pivots @ pivots.T))
    # twice the distance from the plane between two pivots, times the distance of these; the margin covers rounding
    over = 2 * (near[np.arange(len(x)), own][:, None] - near)
    visit = (over <= 2 * reach * apart[own] + 1e-6) & (np.arange(len(pivots)) > own[:, None])
    visit[np.arange(len(x)), own] = True
    i, j = np.nonzero(visit)
    return i, j, own[i] == j


def _placed(batch: pa.RecordBatch, pivots: dict, reach: float) -> Iterator[tuple[tuple, np.ndarray, np.ndarray, np.ndarray]]:
    """For each label and dimension: (label, dim), rows of the batch, their cells, whether at home."""
    label, dim = batch.column("label").to_numpy(), batch.column("dim").to_numpy()
    for name in sorted(set(zip(label.tolist(), dim.tolist(), strict=True))):
        rows = np.flatnonzero((label == name[0]) & (dim == name[1]))
        if name not in pivots:
            yield name, rows, np.zeros(len(rows), np.int64), np.ones(len(rows), bool)
            continue
        i, j, home = _visits(_unit(_raw(batch.column("embedding").take(pa.array(rows)), name[1])), pivots[name], reach)
        yield name, rows[i], j, home


def _counted(held, reach: float):
    """How many vectors each cell of a label with pivots holds, and how many visit it."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for (label, dim), _, cell, home in _placed(batch, held.value, reach):
                if (label, dim) in held.value:
                    n, inside = np.bincount(cell), np.bincount(cell, home).astype(np.int64)
                    k = len(n)
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(k, label, np.int64)), pa.array(np.full(k, dim, np.int32)), pa.array(np.arange(k, dtype=np.int32)), pa.array(inside), pa.array(n - inside)], ["label", "dim", "cell", "inside", "visitors"])

    return run


def _dealt(held, reach: float, turn: int, rounds: int):
    """Vectors at the parts of cells that a round joins. ``held``: pivots and the number of parts of each cell that has several."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pivots, parts = held.value
        for batch in batches:
            rep = batch.column("rep").to_numpy().view(np.uint64)
            # upper bits of a product, as numbers of vectors may be even steps
            mixed = ((rep * np.uint64(0x9E3779B97F4A7C15)) >> np.uint64(33)).astype(np.int64)
            for (label, dim), at, cell, home in _placed(batch, pivots, reach):
                some = parts.get((label, dim), {})
                many = np.ones(int(cell.max()) + 1, np.int64)
                for k, n in some.items():
                    if k < len(many):
                        many[k] = n
                own = mixed[at] % many[cell]
                # a vector at home meets its own part and the later ones, a visitor meets all
                first = np.where(home, own, 0)
                times = many[cell] - first
                part = np.repeat(first, times) + np.arange(times.sum()) - np.repeat(np.cumsum(times) - times, times)
                at, cell, home = np.repeat(at, times), np.repeat(cell, times), np.repeat(home, times) & (part == np.repeat(own, times))
                now = np.flatnonzero((label % rounds + 31 * cell + 17 * part) % rounds == turn)
                # visits of one batch may be many times its size
                for lo in range(0, len(now), 4096):
                    few = now[lo : lo + 4096]
                    out = batch.take(pa.array(at[few]))
                    yield pa.RecordBatch.from_arrays([*out.columns, pa.array(cell[few].astype(np.int32)), pa.array(part[few].astype(np.int32)), pa.array(home[few])], [*out.schema.names, "cell", "part", "home"])

    return run


def _roots(n: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Smallest position that each of ``n`` positions reaches by the links a-b."""
    root = np.arange(n)
    while len(a):
        low = np.minimum(root[a], root[b])
        new = root.copy()
        np.minimum.at(new, root[a], low)
        np.minimum.at(new, root[b], low)
        np.minimum.at(new, a, low)
        np.minimum.at(new, b, low)
        new = new[new]
        if (new == root).all():
            return root
        root = new
    return root


class _Side:
    """Vectors of a batch with what their comparison needs.

    The sketch is a projection and the length of what it leaves out: by the Cauchy-Schwarz inequality no product of two sketches is less than
    that of the vectors, but for rounding in single precision.
    """

    def __init__(self, raw: np.ndarray, rep: np.ndarray, copies: np.ndarray) -> None:
        self.raw, self.rep, self.copies = raw, rep, copies.astype(np.float64)
        wide = raw.astype(np.float64)
        self.norm = np.sqrt((wide * wide).sum(1))
        self.x = wide / self.norm[:, None]
        dim = raw.shape[1]
        self.sketch = self.x.astype(np.float32)
        if dim > SKETCH + 5:
            low = self.x @ np.linalg.qr(np.random.default_rng(0).normal(size=(dim, SKETCH)))[0]
            self.sketch = np.column_stack([low, np.sqrt(np.maximum(0, 1 - (low * low).sum(1)))]).astype(np.float32)


def _near(p: _Side, q: _Side, rows: slice, cols: slice, cosine: float) -> tuple[np.ndarray, np.ndarray]:
    """Positions in ``p`` and ``q`` of the pairs of a tile that link."""
    maybe = p.sketch[rows] @ q.sketch[cols].T >= np.float32(cosine - 1e-5)
    if np.count_nonzero(maybe) > maybe.size // 20:
        value = p.x[rows] @ q.x[cols].T
        a, b = np.nonzero(value >= cosine - 1e-9)
        value = value[a, b]
        a, b = a + rows.start, b + cols.start
    else:
        a, b = np.nonzero(maybe)
        a, b = a + rows.start, b + cols.start
        value = np.einsum("ij,ij->i", p.x[a], q.x[b])
    keep = value >= cosine - 1e-9
    close = np.flatnonzero(np.abs(value - cosine) < 1e-9)
    if len(close):
        # decided by the plain quotient in double precision
        i, j = a[close], b[close]
        keep[close] = (p.raw[i].astype(np.float64) * q.raw[j].astype(np.float64)).sum(1) / (p.norm[i] * q.norm[j]) >= cosine
    return a[keep], b[keep]


class _Cell:
    """A part of a cell: the vectors at home are held, visitors are compared with them as they pass."""

    def __init__(self, dim: int, cosine: float) -> None:
        self.dim, self.cosine, self.batches, self.home = dim, cosine, [], None

    def _side(self, batches: list[pa.RecordBatch]) -> _Side:
        columns = [np.concatenate([_raw(b.column("embedding"), self.dim) for b in batches])]
        return _Side(*columns, *[np.concatenate([b.column(c).to_numpy() for b in batches]) for c in ("rep", "copies")])

    def _close(self) -> None:
        """All vectors at home are there: they are compared with each other."""
        if self.home is not None or not self.batches:
            return
        self.home, self.batches = self._side(self.batches), []
        n = len(self.home.rep)
        self.root, self.links = np.arange(n), np.zeros(n)
        for at in range(0, n, TILE):
            for to in range(at, n, WIDE):
                a, b = _near(self.home, self.home, slice(at, at + TILE), slice(to, to + WIDE), self.cosine)
                a, b = a[a < b], b[a < b]
                self.links += np.bincount(a, self.home.copies[b], n) + np.bincount(b, self.home.copies[a], n) if len(a) else 0
                self._unite(a, b)

    def _unite(self, a: np.ndarray, b: np.ndarray) -> None:
        if len(a):
            ends = np.unique(np.stack([self.root[a], self.root[b]]), axis=1)
            self.root = _roots(len(self.root), *ends)[self.root]

    def hold(self, batch: pa.RecordBatch) -> None:
        self.batches.append(batch)

    def visit(self, batch: pa.RecordBatch) -> Iterator[pa.RecordBatch]:
        self._close()
        if self.home is None:  # nobody is at home
            return
        guests = self._side([batch])
        n, m = len(self.home.rep), len(guests.rep)
        links, host = np.zeros(m), np.full(m, -1)
        for at in range(0, m, TILE):
            for to in range(0, n, WIDE):
                a, b = _near(guests, self.home, slice(at, at + TILE), slice(to, to + WIDE), self.cosine)
                if not len(a):
                    continue
                links += np.bincount(a, self.home.copies[b], m)
                self.links += np.bincount(b, guests.copies[a], n)
                new = np.flatnonzero(host[a] < 0)
                host[a[new]] = b[new]
                # what links with a visitor is one component
                self._unite(host[a], b)
        found = np.flatnonzero(host >= 0)
        if len(found):
            yield _found(guests.rep[found], self.home.rep[host[found]], links[found])

    def result(self) -> Iterator[pa.RecordBatch]:
        self._close()
        if self.home is not None:
            found = np.flatnonzero((self.links > 0) | (self.root != np.arange(len(self.root))))
            if len(found):
                yield _found(self.home.rep[found], self.home.rep[self.root[found]], self.links[found])


def _found(rep: np.ndarray, root: np.ndarray, links: np.ndarray) -> pa.RecordBatch:
    return pa.RecordBatch.from_arrays([pa.array(rep), pa.array(root), pa.array(links.astype(np.int64))], ["rep", "root", "links"])


def _join(cosine: float):
    """Links of the parts of cells in a task, sorted by part with the vectors at home first: (rep, root, links), weights and a spanning forest."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        key, cell = None, None
        for batch in batches:
            if not batch.num_rows:
                continue
            keys = np.stack([batch.column(c).to_numpy().astype(np.int64) for c in ("label", "dim", "cell", "part")])
            ends = np.flatnonzero((keys[:, 1:] != keys[:, :-1]).any(0)) + 1
            for lo, hi in pairwise([0, *ends.tolist(), batch.num_rows]):
                now = tuple(keys[:, lo].tolist())
                if now != key:
                    if cell:
                        yield from cell.result()
                    key, cell = now, _Cell(now[1], cosine)
                some = batch.slice(lo, hi - lo)
                home = int(some.column("home").to_numpy(zero_copy_only=False).sum())
                if home:
                    cell.hold(some.slice(0, home))
                if home < hi - lo:
                    yield from cell.visit(some.slice(home))
        if cell:
            yield from cell.result()

    return run


def _held_rows(dim: Column) -> Column:
    return F.least(F.lit(SLICE), F.greatest(F.lit(HELD) / dim, F.lit(1))).cast("long")


def _pivots(reps: DataFrame, total: int) -> dict:
    """(label, dim) -> unit pivots, for the labels with more than a cell of vectors; MAX_PIVOTS or so in all, chosen by hash."""
    cell = F.greatest(F.lit(-(-total // MAX_PIVOTS)), F.least(F.lit(max(CELL, total // CELLS)), _held_rows(F.col("dim"))))
    large = reps.groupBy("label", "dim").agg(F.count("*").alias("n")).withColumn("want", F.ceil(F.col("n") / cell)).where("want > 1")  # fewer than MAX_PIVOTS groups
    some = reps.join(F.broadcast(large), ["label", "dim"]).where(F.pmod(F.xxhash64("rep"), F.col("n")) < F.col("want"))
    out: dict = {}
    for r in some.select("label", "dim", "embedding").limit(4 * MAX_PIVOTS).collect():
        out.setdefault((r["label"], r["dim"]), []).append(r["embedding"])
    return {k: _unit(v) for k, v in out.items()}


def _plan(reps: DataFrame, held, reach: float, total: int, components_of_all: int) -> tuple[dict, int]:
    """Parts of the cells that are larger than a task holds, and the number of rounds."""
    counted = reps.select("label", "dim", "embedding").mapInArrow(_counted(held, reach), "label long, dim int, cell int, inside long, visitors long")
    cells = counted.groupBy("label", "dim", "cell").agg(F.sum("inside").alias("inside"), F.sum("visitors").alias("visitors")).collect() if held.value else []  # 4 * MAX_PIVOTS at most
    lone = reps.groupBy("label", "dim").agg(F.count("*").alias("n")).where(F.col("n") > _held_rows(F.col("dim"))).collect()  # fewer than vectors / SLICE, or components / HELD
    sizes = [(r["label"], r["dim"], r["cell"], r["inside"], r["visitors"]) for r in cells]
    sizes += [(r["label"], r["dim"], 0, r["n"], 0) for r in lone if (r["label"], r["dim"]) not in held.value]
    parts: dict = {}
    sent = components_of_all
    for label, dim, cell, inside, visitors in sizes:
        n = -(-inside // max(1, min(SLICE, HELD // dim)))
        if n > 1:
            parts.setdefault((label, dim), {})[cell] = n
        sent += dim * (inside * max(0, n - 1) // 2 + visitors * max(1, n))
    return parts, max(1, int(-(-sent // max(ROUND * components_of_all, LEAST_ROUND))))


def _links(reps: DataFrame, cosine: float) -> DataFrame:
    """(rep, root, links) of the vectors that link, from each part of a cell that they meet in."""
    spark, reach = reps.sparkSession, float(np.sqrt(2 - 2 * cosine))
    total, size = reps.agg(F.count("*"), F.coalesce(F.sum("dim"), F.lit(0))).first()
    pivots = _pivots(reps, total)
    parts, rounds = _plan(reps, spark.sparkContext.broadcast(pivots), reach, total, size)
    held = spark.sparkContext.broadcast((pivots, parts))  # MAX_PIVOTS vectors or so
    key, n = ["label", "dim", "cell", "part"], int(spark.conf.get("spark.sql.shuffle.partitions"))
    vectors = reps.select("label", "embedding", "rep", "copies", "dim")
    kind = vectors.schema["embedding"].dataType.simpleString()
    found = []
    for turn in range(rounds):
        dealt = vectors.mapInArrow(_dealt(held, reach, turn, rounds), f"label long, embedding {kind}, rep long, copies long, dim int, cell int, part int, home boolean")
        sorted_ = dealt.repartition(n, *key).sortWithinPartitions(*key, F.col("home").desc())
        # cut by itself, so that the vectors sent in a round go before the next one
        found.append(cut(sorted_.mapInArrow(_join(cosine), "rep long, root long, links long"), "vector-links"))
    return reduce(DataFrame.unionByName, found)


def near_vectors(vectors: DataFrame, cosine: float = 0.98, id_col: str = "vec_id", vector_col: str = "embedding", label_col: str = "label") -> DataFrame:
    """One row per row of ``vectors``: vec_id, n_links, component_id, kept.

    Rows link if their labels are equal and not null, their vectors have the same length and their cosine in double
    precision is ``cosine`` at least. Vectors that are null, zero or hold null or non-finite components, and rows with a null
    id or label, link with nothing: n_links 0, component_id the own id. Equal vectors are joined once and counted by weight;
    rows that repeat an id are rows of their own but one node of the links. Other columns are not read.
    """
    kind = vectors.schema[vector_col].dataType.simpleString()
    # single precision stays so until vectors are compared
    vector = F.col(vector_col).cast(kind if kind == "array<float>" else "array<double>")
    rows = vectors.select(F.col(id_col).cast("long").alias("vec_id"), F.col(label_col).cast("long").alias("label"), vector.alias("embedding"))
    norm = F.aggregate("embedding", F.lit(0.0), lambda s, x: s + x.cast("double") * x.cast("double"))
    sound = F.forall("embedding", lambda x: x.isNotNull() & ~F.isnan(x) & (F.abs(x) < float("inf"))) & (norm > 0) & (norm < float("inf"))
    rows = rows.withColumn("sound", F.coalesce(sound & F.col("label").isNotNull() & F.col("vec_id").isNotNull(), F.lit(False)))
    # 128 bits stand for a vector where rows find their group
    marks = [F.xxhash64("embedding").alias("mark"), F.xxhash64(F.lit(1), "embedding").alias("mark2")]
    reps = rows.where("sound").groupBy("label", "embedding").agg(F.min("vec_id").alias("rep"), F.count("*").alias("copies"))
    reps = cut(reps.select("*", *marks, F.size("embedding").alias("dim")), "vectors")
    found = settled(vectors.sparkSession, "vector-links", lambda: _links(reps, cosine))
    links = found.groupBy("rep").agg(F.sum("links").alias("links"))
    roots = components(found.where("rep <> root"), "rep", "root").withColumnRenamed("node", "rep")
    groups = reps.select("label", "mark", "mark2", "rep", "copies").join(links, "rep", "left").join(roots, "rep", "left")
    known = rows.select("vec_id", "label", "sound", *marks)
    out = known.join(groups.withColumn("sound", F.lit(True)), ["label", "mark", "mark2", "sound"], "left")
    component = F.coalesce("root", "rep", "vec_id")
    return out.select(
        "vec_id",
        (F.coalesce(F.col("copies") - 1, F.lit(0)) + F.coalesce("links", F.lit(0))).alias("n_links"),
        component.alias("component_id"),
        F.coalesce(F.col("vec_id") == component, F.lit(True)).alias("kept"),
    )


def op7_metric_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_vectors(table(spark, sf_dir, "embeddings"))


SQL = """
WITH RECURSIVE v AS (
  SELECT vec_id, label, embedding::DOUBLE[] AS e FROM embeddings
  WHERE label IS NOT NULL AND embedding IS NOT NULL AND len(list_filter(embedding, lambda x: x IS NULL OR NOT isfinite(x))) = 0
    AND list_sum(list_transform(embedding::DOUBLE[], lambda x: x * x)) > 0
),
links AS (SELECT a.vec_id AS a, b.vec_id AS b FROM v a JOIN v b ON a.label = b.label AND a.vec_id <> b.vec_id AND list_cosine_similarity(a.e, b.e) >= 0.98),
reach AS (SELECT a AS n, a AS r FROM links UNION SELECT k.b, q.r FROM reach q JOIN links k ON k.a = q.n)
SELECT vec_id, coalesce(c.n, 0) AS n_links, least(vec_id, coalesce(m.r, vec_id)) AS component_id, least(vec_id, coalesce(m.r, vec_id)) = vec_id AS kept
FROM embeddings
LEFT JOIN (SELECT a, count(*) AS n FROM links GROUP BY a) c ON c.a = vec_id
LEFT JOIN (SELECT n, min(r) AS r FROM reach GROUP BY n) m ON m.n = vec_id
"""
