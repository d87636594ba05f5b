"""Near-duplicate documents by weighted MinHash of word-shingle multisets.

A signature comes from Poisson processes over the discretised weights of each shingle: dyadic weight ranges have processes
of their own, points of a range fall to a unit of it by halving, and those above the shingle's weight are dropped. All points
up to a time at which every register has one are made, so each register holds the earliest point of the whole multiset, and two
documents agree in it with the probability of their weighted Jaccard similarity. Bands of registers give candidates;
multiset overlap is verified exactly.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, settled, table
from .leaders import linked_components
from .words import Chunk, chunks, mix, sliced

SHINGLE, SIMILARITY = 5, 0.8
#: At similarity 0.8 a pair shares no band once in 20,000 pairs.
BANDS, ROWS = 25, 5
#: Bytes of text whose points are made at a time.
CHUNK = 1 << 20
_GOLD = np.uint64(0x9E3779B97F4A7C15)


def shingles(chunk: Chunk, size: int = SHINGLE) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(text, hash, weight) of the distinct shingles of each text, in order of text and hash. A text of fewer words is one shingle."""
    words, of = chunk.words()
    if not len(words):
        return np.zeros(0, np.int64), np.zeros(0, np.uint64), np.zeros(0, np.int64)
    first = np.searchsorted(of, of)  # where the word's text begins
    n = np.bincount(of, minlength=len(chunk.lengths))[of]
    place = np.arange(len(words)) - first
    starts = np.flatnonzero(place <= np.maximum(n - size, 0))
    h = np.zeros(len(starts), np.uint64)
    for k in range(size):
        at = np.minimum(starts + k, len(words) - 1)
        there = place[starts] + k < n[starts]
        h = np.where(there, mix(h * np.uint64(0xD1342543DE82EF95) + words[at]), h + np.uint64(k + 1))
    text = of[starts]
    # distinct hashes of each text: sorted within it
    order = np.lexsort((h, text))
    text, h = text[order], h[order]
    new = np.concatenate([[True], (text[1:] != text[:-1]) | (h[1:] != h[:-1])])
    begin = np.flatnonzero(new)
    return text[begin], h[begin], np.diff([*begin, len(h)])


def _uniform(x: np.ndarray) -> np.ndarray:
    return ((mix(x) >> np.uint64(11)).astype(np.float64) + 0.5) * 2.0**-53


def signatures(text: np.ndarray, h: np.ndarray, weight: np.ndarray, texts: int, registers: int = BANDS * ROWS) -> np.ndarray:
    """A row of ``registers`` for each text; texts without a shingle have zeros."""
    out = np.zeros((texts, registers), np.uint64)
    total = np.bincount(text, weight, texts)
    # one process for [0, 1), and for each [2^(k-1), 2^k) that begins below the weight
    ranges = np.frexp((weight - 1).astype(np.float64))[1]
    again = np.repeat(np.arange(len(h)), ranges + 1)
    level = np.arange(len(again)) - np.repeat(np.cumsum(ranges + 1) - ranges - 1, ranges + 1)
    of, key, top = text[again], mix(h[again] + level.astype(np.uint64) * _GOLD), weight[again]
    rate = np.where(level > 0, 2.0 ** (level - 1.0), 1.0)
    todo = total > 0
    with np.errstate(divide="ignore"):
        limit = registers * (np.log(registers) + 3.5) / total
    while todo.any():
        best = np.full(texts * registers, np.inf)
        live = np.flatnonzero(todo[of])
        time, step, found = np.zeros(len(live)), 0, []
        while len(live):
            k = key[live] + np.uint64(step * int(_GOLD) & (1 << 64) - 1)
            time = time - np.log(_uniform(k)) / rate[live]
            on = time < limit[of[live]]
            live, time, k = live[on], time[on], k[on]
            # the unit of the range that the point falls to
            width = rate[live].astype(np.int64)
            unit = np.where(level[live] > 0, width + (_uniform(k + np.uint64(1)) * width).astype(np.int64), 0)
            seen = np.flatnonzero(unit < top[live])
            slot = of[live[seen]] * registers + (_uniform(k[seen] + np.uint64(2)) * registers).astype(np.int64)
            np.minimum.at(best, slot, time[seen])
            found.append((slot, time[seen], mix(k[seen] + np.uint64(3))))
            step += 1
        full = ~np.isinf(best.reshape(texts, registers)).any(1) & todo
        for slot, when, name in found:
            won = best[slot] == when
            rows = full[slot[won] // registers]
            out.reshape(-1)[slot[won][rows]] = name[won][rows]
        todo &= ~full
        limit = limit * 3
    return out


def _bands(signature: np.ndarray) -> np.ndarray:
    out = np.zeros((len(signature), BANDS), np.uint64)
    for k in range(ROWS):
        out = mix(out * np.uint64(3) + signature[:, k::ROWS][:, :BANDS])
    return out


def _occurrences(text: np.ndarray, h: np.ndarray, weight: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """One number for each occurrence of a shingle: the overlap of multisets is that of these sets."""
    nth = np.arange(weight.sum()) - np.repeat(np.cumsum(weight) - weight, weight)
    return np.repeat(text, weight), mix(np.repeat(h, weight) + nth.astype(np.uint64) * _GOLD)


def _sketch(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in sliced(batches):
        texts = [t.encode("utf-8", "replace") for t in batch.column("text").to_pylist()]
        for chunk in chunks(texts, most=CHUNK):
            size = len(chunk.lengths)
            text, h, weight = shingles(chunk)
            n = np.bincount(text, weight, size).astype(np.int64)
            both = []
            for seed in (1, 2):  # of equal multisets, equal
                part = mix(h * np.uint64(2 * seed + 1) + weight.astype(np.uint64) * _GOLD)
                running = np.concatenate([[0], np.cumsum(part, dtype=np.uint64)])
                edge = np.searchsorted(text, np.arange(size + 1))
                both.append((running[edge[1:]] - running[edge[:-1]]).view(np.int64))
            bands = _bands(signatures(text, h, weight, size)).view(np.int64)
            yield pa.RecordBatch.from_arrays(
                [
                    batch.column("doc_id").slice(chunk.first, size),
                    pa.array(n),
                    pa.array(both[0]),
                    pa.array(both[1]),
                    pa.ListArray.from_arrays(pa.array(np.arange(size + 1) * BANDS, pa.int32()), pa.array(bands.reshape(-1))),
                ],
                ["doc_id", "n", "d1", "d2", "bands"],
            )


def _codes(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    for batch in sliced(batches):
        texts = [t.encode("utf-8", "replace") for t in batch.column("text").to_pylist()]
        for chunk in chunks(texts, most=CHUNK):
            text, code = _occurrences(*shingles(chunk))
            edge = np.searchsorted(text, np.arange(len(chunk.lengths) + 1))
            yield pa.RecordBatch.from_arrays(
                [batch.column("rep").slice(chunk.first, len(chunk.lengths)), pa.ListArray.from_arrays(pa.array(edge, pa.int32()), pa.array(code.view(np.int64)))], ["rep", "codes"]
            )


def _verified(pairs: DataFrame, codes: DataFrame) -> DataFrame:
    """(a, b) of the pairs whose multisets overlap enough."""
    left, right = codes.select(F.col("rep").alias("a"), F.col("codes").alias("x")), codes.select(F.col("rep").alias("b"), F.col("codes").alias("y"))
    both = pairs.join(left, "a").join(right, "b").select("a", "b", F.size(F.array_intersect("x", "y")).alias("same"), (F.size("x") + F.size("y")).alias("all"))
    return both.where(F.col("same") >= SIMILARITY * (F.col("all") - F.col("same"))).select("a", "b")


def _roots(source: DataFrame, reps: DataFrame) -> DataFrame:
    """(node, root) of the linked ones of the multisets ``reps``: (rep, n, bands); ``source`` has their texts."""
    bands = reps.select("rep", "n", F.posexplode("bands").alias("band", "key"))
    sizes = bands.groupBy("band", "key").agg(F.count("*").alias("c"), F.min("rep").alias("leader")).where("c > 1").select("band", "key", "leader")
    members = cut(bands.join(sizes, ["band", "key"]), "buckets")
    wanted = members.groupBy("rep").agg(F.first("n").alias("n")).select("rep")
    codes = cut(source.join(wanted.withColumnRenamed("rep", "doc_id"), "doc_id").select(F.col("doc_id").alias("rep"), "text").mapInArrow(_codes, "rep long, codes array<long>").dropDuplicates(["rep"]), "shingles")
    return linked_components(members, lambda pairs: _verified(pairs, codes), lambda some: codes.join(some, "rep", "left_semi"), SIMILARITY)


def near_groups(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per row of ``docs``: doc_id, class_id (smallest id reachable by links), kept (doc_id = class_id), n_shingles.

    Documents link if the multisets of their shingles of five lower-case words overlap by 0.8 (weighted Jaccard). A text of one
    to four words is one shingle; null and empty texts and rows with a null id link with nothing. Rows that repeat an id are one
    node. Equal multisets are joined once. Other columns are not read.

    Every document is compared with a leader of its buckets; what a leader settles needs no other comparison inside its
    component. Buckets of two components are refined by the rarest shingles of their documents, which rules out only pairs that
    cannot be similar, and rounds go on until no uncompared pair of two components is left. No pair is left out.
    """
    source = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.coalesce(F.col(text_col), F.lit("")).alias("text"))
    sketch = cut(source.mapInArrow(_sketch, "doc_id long, n long, d1 long, d2 long, bands array<long>"), "sketches")
    sound = sketch.where("n > 0 and doc_id is not null")
    reps = sound.groupBy("d1", "d2", "n").agg(F.min("doc_id").alias("rep"), F.min_by("bands", "doc_id").alias("bands"))
    reps = cut(reps, "multisets")
    roots = settled(docs.sparkSession, "roots", lambda: _roots(source, reps))
    members_of = reps.join(roots.withColumnRenamed("node", "rep"), "rep", "left").select("d1", "d2", "n", F.coalesce("root", "rep").alias("root"))
    out = sketch.join(members_of, ["d1", "d2", "n"], "left")
    class_id = F.coalesce("root", "doc_id")
    return out.select("doc_id", class_id.alias("class_id"), F.coalesce(F.col("doc_id") == class_id, F.lit(True)).alias("kept"), F.col("n").alias("n_shingles"))


def drop_near(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """The rows of ``docs`` that stay, with their own columns: one document of each group; rows with a null id stay."""
    gone = near_groups(docs, id_col, text_col).where("not kept").select(F.col("doc_id").alias("_gone")).distinct()
    return docs.join(gone, docs[id_col] == F.col("_gone"), "left_anti")


def op3_bag_minhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_groups(table(spark, sf_dir, "documents"))


SQL = None
