"""Components of verified candidates from banding buckets, without all pairs of a bucket.

Each member is first compared with the smallest leader of its buckets, which settles most families. Buckets that still hold two
components are refined exactly: codes of their members are ordered by how common they are, and two members can only be similar
enough if they share a code among the first, rarest ones, at places that leave room for the overlap. Members that share such a
code are compared with leaders again; rounds with more leaders go on until none holds uncompared members of two components.
Which links exist is decided by the caller's exact verification alone. Where the caller has sketches, two members meet with them, so
that a join gives no pair that its sketches exclude.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator
from dataclasses import dataclass
from functools import reduce

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import components, cut, discard, settled
from .words import sliced

#: Leaders of a refined bucket in the first round, and how many times more in each later one.
FIRST_LEADERS, MORE_LEADERS = 16, 64
#: Codes are counted in so many slots, whatever the input: the table sent to all tasks has a fixed size.
SLOTS = 1 << 20
_EPS = 1e-6


@dataclass
class Sketches:
    """``rows``: (rep, more columns), stored, one row of bounded size a node. ``far`` takes two suffixes of those columns; it is at most ``limit`` for all pairs that link."""

    rows: DataFrame
    far: Callable[[str, str], Column]
    limit: float

    def near(self, x: str, y: str) -> Column:
        return self.far(x, y) <= self.limit

    def names(self) -> list[str]:
        return [c for c in self.rows.columns if c != "rep"]

    def of(self, rep: str, tag: str) -> DataFrame:
        return self.rows.select(F.col("rep").alias(rep), *self.side(tag))

    def side(self, tag: str) -> list[Column]:
        return [F.col(c).alias(f"{c}{tag}") for c in self.names()]

    def pairs(self, pairs: DataFrame) -> DataFrame:
        """Those of the pairs (a, b) that may link."""
        return pairs.join(self.of("a", "_x"), "a").join(self.of("b", "_y"), "b").where(self.near("_x", "_y")).select("a", "b")


def _flat(batch: pa.RecordBatch) -> tuple[np.ndarray, np.ndarray]:
    """(edges of the lists, codes) of a batch."""
    lists = batch.column("codes")
    edge, flat = lists.offsets.to_numpy(), lists.values.to_numpy()
    return edge - edge[0], flat[edge[0] : edge[-1]]


def _counted(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    total = np.zeros(SLOTS, np.int64)
    for batch in sliced(batches):
        total += np.bincount(_flat(batch)[1] & (SLOTS - 1), minlength=SLOTS)
    slots = np.flatnonzero(total)
    yield pa.RecordBatch.from_arrays([pa.array(slots.astype(np.int32)), pa.array(total[slots])], ["slot", "n"])


def _slot_counts(codes: DataFrame) -> np.ndarray:
    """How many codes fall to each of the slots; every task sends one number a slot."""
    counted = codes.select("codes").mapInArrow(_counted, "slot int, n long").groupBy("slot").agg(F.sum("n").alias("n")).toArrow()
    out = np.zeros(SLOTS, np.int64)
    out[counted["slot"].to_numpy()] = counted["n"].to_numpy()
    return out


def _by_rarity(of: np.ndarray, count: np.ndarray, flat: np.ndarray) -> np.ndarray:
    """The order of ``of``, then of how common a code is (in steps of an eighth of a power of two), then of the code."""
    step = np.minimum((8 * np.log2(count)).astype(np.uint64), np.uint64(511))
    free = 64 - int(of[-1]).bit_length() - 9 if len(of) else 0
    word = (of.astype(np.uint64) << np.uint64(max(free, 0) + 9)) | (step << np.uint64(max(free, 0))) | (flat.view(np.uint64) >> np.uint64(64 - free) if free > 0 else np.uint64(0))
    order = np.argsort(word)
    tied = np.flatnonzero(word[order[1:]] == word[order[:-1]])
    if (flat[order[tied]] != flat[order[tied + 1]]).any():
        return np.lexsort((flat.view(np.uint64), step, of))
    return order


def _prefixes(codes: DataFrame, similarity: float) -> DataFrame:
    """(key, rep, n, pos): the rarest codes of each ``rep``, one of which any similar one has as well. ``codes``: (rep, codes), distinct codes."""
    counts = codes.sparkSession.sparkContext.broadcast(_slot_counts(codes))

    def first(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        common = counts.value
        for batch in sliced(batches):
            edge, flat = _flat(batch)
            size = np.diff(edge)
            of = np.repeat(np.arange(len(size)), size)
            count = common[flat & (SLOTS - 1)]
            order = _by_rarity(of, count, flat)
            place = np.arange(len(flat)) - np.repeat(edge[:-1], size)
            longest = size - np.ceil(similarity * size - _EPS).astype(np.int64)
            # a code that stands alone in its slot is shared with nobody
            keep = np.flatnonzero((place <= longest[of]) & (count[order] > 1))
            yield pa.RecordBatch.from_arrays(
                [pa.array(flat[order[keep]]), batch.column("rep").take(pa.array(of[keep])), pa.array(size[of[keep]].astype(np.int64)), pa.array(place[keep].astype(np.int64))], ["key", "rep", "n", "pos"]
            )

    rep = codes.schema["rep"].dataType.simpleString()
    return codes.mapInArrow(first, f"key long, rep {rep}, n long, pos long")


def rare_codes(codes: DataFrame, similarity: float) -> DataFrame:
    """What ``_prefixes`` gives, with DataFrame functions only: codes are counted exactly. Codes that one ``rep`` alone has are its rarest and give no key.

    A code is counted where it stands: a join with counts would move each row once more, as most codes of a family are shared.
    """
    rows = codes.select("rep", F.size("codes").cast("long").alias("n"), F.explode("codes").alias("key"))
    counted = rows.withColumn("c", F.count("*").over(Window.partitionBy("key"))).where("c > 1")
    shared = counted.groupBy("rep", "n").agg(F.sort_array(F.collect_list(F.struct("c", "key"))).alias("shared"))
    alone = F.col("n") - F.size("shared")
    longest = F.col("n") - F.ceil(similarity * F.col("n") - _EPS)
    # the first of all codes up to ``longest``; those alone come before the shared ones
    first = F.slice("shared", F.lit(1), F.greatest(longest - alone + 1, F.lit(0)).cast("int"))
    shared = shared.select("rep", "n", alone.alias("alone"), F.posexplode(first).alias("i", "code"))
    return shared.select(F.col("code.key").alias("key"), "rep", "n", (F.col("alone") + F.col("i")).alias("pos"))


def linked_components(
    members: DataFrame,
    verified: Callable[[DataFrame], DataFrame],
    codes: Callable[[DataFrame], DataFrame],
    similarity: float,
    rarest: Callable[[DataFrame, float], DataFrame] = _prefixes,
    whole: int = 0,
    most: int = 0,
    sketches: Sketches | None = None,
    local: int = 0,
) -> DataFrame:
    """(node, root) of the linked nodes. ``members``: (band, key, rep, n, leader), stored; ``n``: the node's size.

    ``codes`` gives (rep, codes) of the nodes in a column ``rep``; the overlap of two nodes is that of their codes. ``verified`` keeps those of the
    pairs (a, b), a < b, that link. A pair whose sizes, places or ``sketches`` exclude the similarity is not verified. Buckets with at most ``whole`` pairs
    of different components a member are compared whole, so that the pairs looked at grow with the members; ``rarest`` refines the others.
    With ``most``, pairs are verified in rounds of about so many, so that the disk holds what one round sends. Components of at most ``local`` links
    are found on the driver.
    """
    spark = members.sparkSession

    def in_rounds(pairs: DataFrame) -> DataFrame:
        rounds = max(1, -(-pairs.count() // most)) if most else 1
        now = lambda turn: pairs.where(F.pmod(F.xxhash64("a", "b"), F.lit(rounds)) == turn) if rounds > 1 else pairs
        return reduce(DataFrame.unionByName, [cut(verified(now(turn)), "links") for turn in range(rounds)])

    def rooted_in(links: DataFrame) -> DataFrame:
        if local and links.count() <= local:
            return cut(spark.createDataFrame(_local_components(links.toArrow())), "roots")
        return settled(spark, "roots", lambda: components(links, "a", "b"))

    # first each node with the smallest of its leaders
    asked = members.groupBy("rep").agg(F.min("leader").alias("a"), F.first("n").alias("n")).where("rep <> a")
    if not sketches:
        sizes = members.select(F.col("rep").alias("a"), F.col("n").alias("na")).distinct()
        asked = asked.join(sizes, "a").where(F.least("n", "na") >= similarity * F.greatest("n", "na"))
    # both grow by tables, none of which is written again
    done = cut(asked.select("a", F.col("rep").alias("b")), "compared")
    links = in_rounds(cut(sketches.pairs(done), "pairs") if sketches else done)
    leaders, roots = FIRST_LEADERS, rooted_in(links)

    def compared(made: DataFrame) -> tuple[DataFrame, DataFrame]:
        """(links, pairs) of the pairs made that are not done."""
        pairs = cut(made.join(done, ["a", "b"], "left_anti"), "pairs", fused=not sketches)
        return in_rounds(pairs), pairs

    buckets = members.select("band", "key", "rep")
    if whole:
        opened = cut(_measured(_rooted(buckets, roots), whole), "open-members")
        few = opened.where("few")
        made = cut(_near_pairs(cut(_sketched(few, sketches), "met-members"), sketches), "near-pairs", fused=False) if sketches else _all_pairs(few)
        # most nodes link with their nearest one, which leaves few pairs of different components
        for some in [_nearest, _apart] if sketches else [lambda made, roots: made]:
            new, pairs = compared(some(made, roots))
            links, done = links.unionByName(new), done.unionByName(pairs)
            discard(roots)
            roots = rooted_in(links)
        buckets = opened.where("not few").select("band", "key", "rep")
        if not buckets.limit(1).count():
            return roots
    unsettled = _open(_rooted(buckets, roots), ["band", "key"]).select("rep").distinct()
    # a place in its bucket stays a member's own, so that each round leaves out those that were leaders before
    prefixes = cut(rarest(codes(unsettled), similarity).withColumn("nth", F.row_number().over(Window.partitionBy("key").orderBy("rep"))), "prefixes")
    before = 0
    while True:
        rest = _open(_rooted(prefixes.where(F.col("nth") > before) if before else prefixes, roots), ["key"])
        now = cut(rest.join(sketches.rows, "rep") if sketches else rest, "open-buckets")
        new, pairs = compared(_pairs(now, before, leaders, similarity, sketches).distinct())
        more = _more(now, leaders)
        done = done.unionByName(pairs)
        before, leaders = leaders, leaders * MORE_LEADERS
        discard(now)
        if new.limit(1).count():
            links = links.unionByName(new)
            discard(roots)
            roots = rooted_in(links)
        if not more:
            return roots


def _local_components(links: pa.Table) -> pa.Table:
    """(node, root) as ``components`` gives them, of links (a, b) of whole numbers."""
    nodes, ends = np.unique(np.concatenate([links["a"].to_numpy(), links["b"].to_numpy()]), return_inverse=True)
    root, (a, b) = np.arange(len(nodes)), np.split(ends, 2)
    while len(a):
        np.minimum.at(root, np.maximum(root[a], root[b]), np.minimum(root[a], root[b]))
        while (root[root] != root).any():
            root = root[root]
        apart = root[a] != root[b]
        a, b = a[apart], b[apart]
    return pa.table({"node": pa.array(nodes, pa.int64()), "root": pa.array(nodes[root], pa.int64())})


def _rooted(rows: DataFrame, roots: DataFrame) -> DataFrame:
    return rows.join(roots.withColumnRenamed("node", "rep"), "rep", "left").withColumn("root", F.coalesce("root", "rep"))


def _open(rows: DataFrame, key: list[str]) -> DataFrame:
    """Rows of the buckets that hold two components."""
    several = rows.groupBy(*key).agg(F.min("root").alias("lo"), F.max("root").alias("hi")).where("lo <> hi").select(*key)
    return rows.join(several, key)


def _measured(rooted: DataFrame, whole: int) -> DataFrame:
    """Members of the buckets that hold two components, with the largest one (``top``), whether there are ``few`` pairs of different components, and how many a member (``share``)."""
    n = F.col("n").cast("double")
    parts = rooted.groupBy("band", "key", "root").agg(F.count("*").alias("n")).groupBy("band", "key")
    found = parts.agg(F.sum(n).alias("n"), F.sum(n * n).alias("own"), F.count("*").alias("parts"), F.max_by("root", "n").alias("top")).where("parts > 1")
    share = (n * n - F.col("own")) / 2 / n
    return rooted.join(found.select("band", "key", "top", share.alias("share"), (share <= whole).alias("few")), ["band", "key"])


def _all_pairs(few: DataFrame) -> DataFrame:
    """Pairs of different components in buckets that have few of them.

    One end is always outside of the largest component, so that the join looks at few pairs, too, however large that component is.
    """
    x = few.where("root <> top").select("band", "key", F.col("rep").alias("x"), F.col("root").alias("rx"))
    y = few.select("band", "key", F.col("rep").alias("y"), F.col("root").alias("ry"), "top")
    met = x.join(y, ["band", "key"]).where("rx <> ry and (ry = top or x < y)")
    return met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct()


def _sketched(few: DataFrame, sketches: Sketches) -> DataFrame:
    """Members with their sketches, the number of their bucket (``at``) and of all buckets of the node, at most one a band (``meets``).

    A node is joined with its sketch once, not once a bucket.
    """
    place = F.struct(F.xxhash64("band", "key").alias("at"), "top")
    nodes = few.groupBy("rep").agg(F.first("root").alias("root"), F.collect_list(place).alias("places")).join(sketches.rows, "rep")
    kept = ["rep", "root", *sketches.names()]
    return nodes.select(*kept, F.col("places.at").alias("meets"), F.explode("places").alias("place")).select(*kept, "meets", "place.*")


def _near_pairs(few: DataFrame, sketches: Sketches) -> DataFrame:
    """(a, b, far) of what ``_all_pairs`` gives, without the pairs that sketches exclude. ``few``: from ``_sketched``.

    A pair is made in the least of the buckets that both ends share, so that the join gives it once.
    """
    x = few.where("root <> top").select("at", F.col("rep").alias("x"), F.col("root").alias("rx"), F.col("meets").alias("mx"), *sketches.side("_x"))
    y = few.select("at", F.col("rep").alias("y"), F.col("root").alias("ry"), "top", F.col("meets").alias("my"), *sketches.side("_y"))
    met = x.join(y, "at").where(F.expr("rx <> ry and (ry = top or x < y)") & sketches.near("_x", "_y") & (F.array_min(F.array_intersect("mx", "my")) == F.col("at")))
    return met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"), sketches.far("_x", "_y").cast("float").alias("far"))


def _nearest(made: DataFrame, roots: DataFrame) -> DataFrame:
    """The pairs (a, b) that are the nearest one of one of their ends."""
    pair = F.struct("far", "a", "b").alias("pair")
    ends = made.select(F.explode(F.array("a", "b")).alias("rep"), pair)
    return ends.groupBy("rep").agg(F.min("pair").alias("pair")).select("pair.a", "pair.b").distinct()


def _apart(made: DataFrame, roots: DataFrame) -> DataFrame:
    """The pairs (a, b) of different components."""
    of = lambda end: roots.select(F.col("node").alias(end), F.col("root").alias(f"root_{end}"))
    both = made.join(of("a"), "a", "left").join(of("b"), "b", "left")
    return both.where(F.coalesce("root_a", "a") != F.coalesce("root_b", "b")).select("a", "b")


def _more(now: DataFrame, leaders: int) -> bool:
    """True if some open bucket has members of two components beyond its first ``leaders``."""
    rest = now.where(F.col("nth") > leaders).groupBy("key").agg(F.min("root").alias("lo"), F.max("root").alias("hi"))
    return rest.where("lo <> hi").limit(1).count() > 0


def _pairs(now: DataFrame, before: int, leaders: int, similarity: float, sketches: Sketches | None = None) -> DataFrame:
    """Pairs (not yet distinct) of different components between the leaders ``before`` + 1 to ``leaders`` of an open bucket and its later members.

    At the first code that two nodes share, their overlap is at most what follows in either.
    """
    side = sketches.side if sketches else lambda tag: []
    first = now.where((F.col("nth") > before) & (F.col("nth") <= leaders)).select("key", F.col("nth").alias("kx"), F.col("rep").alias("x"), F.col("root").alias("rx"), F.col("n").alias("nx"), F.col("pos").alias("px"), *side("_x"))
    other = now.select("key", F.col("nth").alias("ky"), F.col("rep").alias("y"), F.col("root").alias("ry"), F.col("n").alias("ny"), F.col("pos").alias("py"), *side("_y"))
    room = F.least(F.col("nx") - F.col("px"), F.col("ny") - F.col("py"))
    met = first.join(other, "key").where((F.col("kx") < F.col("ky")) & (F.col("rx") != F.col("ry")) & (room * (1 + similarity) >= similarity * (F.col("nx") + F.col("ny")) - _EPS))
    if sketches:
        met = met.where(sketches.near("_x", "_y"))
    return met.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b"))
