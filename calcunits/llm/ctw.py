"""Language-model scores by context-tree weighting over bytes.

Each byte is eight binary decisions. For each decision (a node of the binary tree of byte values) there is a context
tree over the preceding bytes; every node of it has a Krichevsky-Trofimov estimate, and the estimates of all depths
are mixed with the weights that the corpus gives them. A node's counts decide its estimate whatever their order, so the
trees follow exactly from the counts of (context, byte) over all training texts, gathered by an ordinary aggregation.

Nothing of the model is broadcast but the two shallowest depths, whose size is fixed by the alphabet. Texts are dealt into
blocks; each block asks for the distinct words and byte strings it holds, and gets their values by a join.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import cut, table
from .language_id import held_out
from .words import Chunk, chunks

#: Preceding bytes in the deepest context.
DEPTH = 5
#: Distinct words and codes, with their counts, that a task holds before it passes them on.
HELD = 1 << 22
_WORD = np.uint64(1 << 63)
_LOG_HALF = float(np.log(0.5))


def log_gamma(x: np.ndarray) -> np.ndarray:
    """Natural logarithm of the gamma function for x >= 0.5, to about 1e-14: a shifted Stirling series."""
    x = np.asarray(x, dtype=np.float64)
    shift, y = np.zeros_like(x), x.copy()
    for _ in range(9):
        low = y < 10
        shift[low] += np.log(y[low])
        y[low] += 1
    r = 1 / (y * y)
    return (y - 0.5) * np.log(y) - y + 0.5 * np.log(2 * np.pi) + (1 / 12 - r * (1 / 360 - r * (1 / 1260 - r / 1680))) / y - shift


def log_kt(n0: np.ndarray, n1: np.ndarray) -> np.ndarray:
    """Log of the Krichevsky-Trofimov probability of any sequence with n0 zeros and n1 ones."""
    return log_gamma(n0 + 0.5) + log_gamma(n1 + 0.5) - log_gamma(n0 + n1 + 1.0) - np.log(np.pi)


def _decisions(byte: np.ndarray) -> Iterator[tuple[np.ndarray, np.ndarray]]:
    """For each of the eight decisions of a byte: the node (1 to 255) and the bit."""
    byte = byte & np.uint64(255)
    for j in range(8):
        yield (np.uint64(1) << np.uint64(j)) | (byte >> np.uint64(8 - j)), (byte >> np.uint64(7 - j)) & np.uint64(1)


class Nodes:
    """The nodes of one depth and one decision: counts of zeros and ones, and the log of what the subtree says."""

    def __init__(self, n0: np.ndarray, n1: np.ndarray, below: np.ndarray | None):
        own = log_kt(n0, n1)
        self.n0, self.n1 = n0, n1
        #: ``one``: the estimate of a one; ``own``: the part it has in the mixture, deeper contexts have the rest.
        self.one = (n1 + 0.5) / (n0 + n1 + 1)
        self.log_weighted = own if below is None else np.logaddexp(own, below) + _LOG_HALF
        self.own = np.ones(len(own)) if below is None else 1 / (1 + np.exp(np.clip(below - own, -700, 700)))


class Level:
    """All nodes of one depth that some of ``codes`` pass. Sorted by (context, byte), the nodes of a decision are runs."""

    def __init__(self, codes: np.ndarray, n: np.ndarray, depth: int, deeper: Level | None):
        self.mask = np.uint64((1 << 8 * (depth + 1)) - 1)
        order = np.argsort(codes & self.mask)
        key = (codes & self.mask)[order]
        first = np.flatnonzero(np.concatenate([[True], key[1:] != key[:-1]]))
        self.rows, count = key[first], np.add.reduceat(n[order], first).astype(np.float64)
        context = self.rows & ~np.uint64(255)
        self.keys, self.run_of, self.nodes = [], [], []
        for j, (node, bit) in enumerate(_decisions(self.rows)):
            name = context | node
            new = np.concatenate([[True], name[1:] != name[:-1]])
            begin = np.flatnonzero(new)
            total, ones = np.add.reduceat(count, begin), np.add.reduceat(count * (bit == 1), begin)
            below = None
            if deeper is not None:
                at = np.searchsorted(name[begin], deeper.keys[j] & self.mask)
                below = np.bincount(at, deeper.nodes[j].log_weighted, len(begin))
            self.keys.append(name[begin])
            self.run_of.append(np.cumsum(new) - 1)
            self.nodes.append(Nodes(total - ones, ones, below))

    def find(self, codes: np.ndarray) -> np.ndarray:
        return np.searchsorted(self.rows, codes & self.mask)


def _levels(codes: np.ndarray, n: np.ndarray, depth: int) -> list[Level]:
    """Depths ``depth`` down to 2, deepest first. All codes of one pair of last context bytes are here."""
    out: list[Level] = []
    for d in range(depth, 1, -1):
        out.append(Level(codes, n, d, out[-1] if out else None))
    return out


def _table(batches: Iterator[pa.RecordBatch]) -> tuple[np.ndarray, np.ndarray]:
    parts = [(b.column("code").to_numpy(zero_copy_only=False).view(np.uint64), b.column("n").to_numpy(zero_copy_only=False)) for b in batches]
    if not parts:
        return np.zeros(0, np.uint64), np.zeros(0, np.int64)
    return np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])


def _shallow(depth: int):
    """What depth 1 needs of depth 2, by (last byte, node)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, n = _table(batches)
        if len(codes):
            top = _levels(codes, n, depth)[-1]
            key, at = np.unique(np.concatenate(top.keys) & np.uint64(0xFFFF), return_inverse=True)
            sums = [np.bincount(at, np.concatenate([getattr(x, c) for x in top.nodes]), len(key)) for c in ("n0", "n1", "log_weighted")]
            yield pa.RecordBatch.from_arrays([pa.array(key.astype(np.int64)), *map(pa.array, sums)], ["key", "n0", "n1", "below"])

    return run


def _values(depth: int, held):
    """log10 of the mixture's probability of each code's last byte after its context."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        codes, n = _table(batches)
        if not len(codes):
            return
        levels, (one1, own1, one0, own0) = _levels(codes, n, depth), held.value
        rows = [level.find(codes) for level in levels]
        total = np.zeros(len(codes))
        for j, (node, bit) in enumerate(_decisions(codes)):
            p = np.full(len(codes), 0.5)
            for level, row in zip(levels, rows, strict=True):
                at = level.run_of[j][row]
                p = level.nodes[j].own[at] * level.nodes[j].one[at] + (1 - level.nodes[j].own[at]) * p
            at = ((codes & np.uint64(0xFF00)) | node).astype(np.int64)
            p = own1[at] * one1[at] + (1 - own1[at]) * p
            at = node.astype(np.int64)
            p = own0[at] * one0[at] + (1 - own0[at]) * p
            total += np.log10(np.where(bit == 1, p, 1 - p))
        yield pa.RecordBatch.from_arrays([pa.array(codes.view(np.int64)), pa.array(total)], ["code", "value"])

    return run


def _answers(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """(code, blocks, value) as one packed row for each block and batch: its codes and values as bytes."""
    for batch in batches:
        lists = batch.column("blocks")
        block = lists.flatten().to_numpy(zero_copy_only=False)
        if not len(block):
            continue
        row = np.repeat(np.arange(batch.num_rows), lists.value_lengths().to_numpy(zero_copy_only=False))
        order = np.argsort(block, kind="stable")
        block, row = block[order], row[order]
        code, value = batch.column("code").to_numpy()[row], batch.column("value").to_numpy()[row]
        edge = [*np.flatnonzero(np.concatenate([[True], block[1:] != block[:-1]])), len(block)]
        packed = [[x[a:b].tobytes() for a, b in zip(edge, edge[1:], strict=False)] for x in (code, value)]
        yield pa.RecordBatch.from_arrays([pa.array(block[edge[:-1]], pa.int32()), *(pa.array(x, pa.binary()) for x in packed)], ["block", "codes", "values"])


def _codes(chunk: Chunk, depth: int) -> tuple[np.ndarray, np.ndarray]:
    """(context, byte) of each byte of the texts and of the end mark, and the positions where each text begins in that list."""
    # a NUL of a text is byte 255, which UTF-8 never has: 0 is left for the end mark and what precedes a text
    data = np.where(chunk.data == 0, np.where(chunk.outside, 0, 255), chunk.data).astype(np.uint64)
    code = data.copy()
    for k in range(1, depth + 1):
        code[k:] |= data[:-k] << np.uint64(8 * k)
    inside = ~chunk.outside
    inside[chunk.starts + chunk.lengths] = True
    return code[inside], np.cumsum(chunk.lengths + 1) - chunk.lengths - 1


def _merge(parts: list[tuple[np.ndarray, np.ndarray]]) -> tuple[np.ndarray, np.ndarray]:
    keys, n = np.concatenate([p[0] for p in parts]), np.concatenate([p[1] for p in parts])
    order = np.argsort(keys)
    keys = keys[order]
    first = np.flatnonzero(np.concatenate([[True], keys[1:] != keys[:-1]]))
    return keys[first], np.add.reduceat(n[order], first)


def _counted(x: np.ndarray, learn: np.ndarray) -> list[tuple[np.ndarray, np.ndarray]]:
    """Distinct values with their counts where ``learn`` holds; the others count 0."""
    out = []
    for rows, unit in ((x[learn], 1), (x[~learn], 0)):
        if len(rows):
            keys, n = np.unique(rows, return_counts=True)
            out.append((keys, n * unit))
    return out


def _needs(depth: int):
    """Distinct words and codes of a block's texts, with their counts in the training ones.

    A task holds HELD of them at most: what does not merge below half of that goes out, and the aggregation adds it up.
    """

    def rows(block: int, parts: list) -> pa.RecordBatch:
        keys, n = _merge(parts)
        return pa.RecordBatch.from_arrays([pa.array(np.full(len(keys), block, np.int32)), pa.array(keys.view(np.int64)), pa.array(n)], ["block", "code", "n"])

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list = []
        size, now = 0, None
        for batch in batches:
            texts = [t.encode("utf-8", "replace") for t in batch.column("text").to_pylist()]
            learn = ~batch.column("held_out").to_numpy(zero_copy_only=False)
            block = batch.column("block").to_numpy(zero_copy_only=False)
            for b in np.unique(block):
                if b != now:
                    if held:
                        yield rows(now, held)
                    held, size, now = [], 0, int(b)
                mine = np.flatnonzero(block == b)
                taught = learn[mine]
                for chunk in chunks([texts[i] for i in mine], pad=depth):
                    here = taught[chunk.first : chunk.first + len(chunk.lengths)]
                    words, of = chunk.words()
                    codes, _ = _codes(chunk, depth)
                    new = _counted(words | _WORD, here[of]) + _counted(codes, np.repeat(here, chunk.lengths + 1))
                    held += new
                    size += sum(len(x[0]) for x in new)
                    if size > HELD:
                        held = [_merge(held)]
                        size = len(held[0][0])
                        if size > HELD // 2:
                            yield rows(now, held)
                            held, size = [], 0
        if held:
            yield rows(now, held)

    return run


_OUT = "doc_id long, held_out boolean, n_tokens long, n_known long, train_tokens long, base_score double, score double, bits_per_byte double"


def _lookup(codes: np.ndarray, known: np.ndarray, value: np.ndarray) -> np.ndarray:
    """``value`` of each code. Codes are sorted a few thousand at a time with their places in the low bits, so that the search is local."""
    out = np.empty(len(codes))
    bits = np.uint64(16)
    for a in range(0, len(codes), 1 << 16):
        part = codes[a : a + (1 << 16)]
        both = np.sort((part << bits) | np.arange(len(part), dtype=np.uint64))
        at = np.searchsorted(known, both >> bits)
        if (known[np.minimum(at, len(known) - 1)] != both >> bits).any():
            raise RuntimeError("a block's texts changed between two reads")
        out[a + (both & np.uint64(0xFFFF)).astype(np.int64)] = value[at]
    return out


def _scored(depth: int, train_tokens: int, distinct: int, ends: int):
    def run(texts: pa.Table, values: pa.Table) -> pa.Table:
        code = np.frombuffer(b"".join(values.column("codes").to_pylist()), np.uint64)
        value = np.frombuffer(b"".join(values.column("values").to_pylist()), np.float64)
        order = np.argsort(code)
        code, value = code[order], value[order]
        split = np.searchsorted(code, _WORD)
        grams, gram_value, word, count = code[:split], value[:split], code[split:], value[split:]
        unit = np.log10(train_tokens + 1.0 * (distinct + 1))
        word_score = np.log10(count + 1) - unit
        end_score = np.log10(ends + 1) - unit
        whole = [(t or "").encode("utf-8", "replace") for t in texts.column("text").to_pylist()]
        out = np.zeros((4, len(whole)))
        for chunk in chunks(whole, pad=depth):
            rows = slice(chunk.first, chunk.first + len(chunk.lengths))
            found, of = chunk.words()
            at = np.searchsorted(word, found | _WORD)
            size = len(chunk.lengths)
            out[0, rows] = np.bincount(of, minlength=size)
            out[1, rows] = np.bincount(of, count[at] > 0, size) if len(of) else 0
            out[2, rows] = np.bincount(of, word_score[at], size) if len(of) else 0
            codes, begin = _codes(chunk, depth)
            out[3, rows] = np.add.reduceat(_lookup(codes, grams, gram_value), begin)
        length = np.array([len(t) + 1 for t in whole])
        n = len(whole)
        return pa.table(
            {
                "doc_id": texts.column("doc_id"),
                "held_out": texts.column("held_out"),
                "n_tokens": pa.array(out[0].astype(np.int64) + 1),
                "n_known": pa.array(out[1].astype(np.int64) + (ends > 0)),
                "train_tokens": pa.array(np.full(n, train_tokens, np.int64)),
                "base_score": pa.array(out[2] + end_score),
                "score": pa.array(out[3]),
                "bits_per_byte": pa.array(-out[3] * np.log2(10) / length),
            }
        )

    return run


def score(docs: DataFrame, depth: int = DEPTH, id_col: str = "doc_id", text_col: str = "text", folds: int = 7, stored: bool = False) -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score, bits_per_byte.

    Learns from the rows that are not held out. ``score`` is the model's log10 probability of the bytes of the text, A-Z in
    lower case, and of its end; ``base_score`` that of its words by add-one counts. Null text is empty. A null id is
    never held out; repeated rows are rows of their own. Without training rows all estimates are one half. Other columns are
    not read. ``depth`` is 2 to 5. A block is a task of the first read; ``stored`` says that ``docs`` is read from files,
    whose tasks are the same each time. Otherwise the texts are stored first. A block that changed is an error, never a wrong score.
    """
    if not 2 <= depth <= 5:
        raise ValueError("depth is 2 to 5")
    spark = docs.sparkSession
    texts = docs.select(
        F.col(id_col).cast("long").alias("doc_id"), held_out(id_col, folds).alias("held_out"), F.coalesce(F.col(text_col), F.lit("")).alias("text")
    )
    if not stored:
        texts = cut(texts, "texts")
    texts = texts.withColumn("block", F.spark_partition_id())
    asked = texts.mapInArrow(_needs(depth), "block int, code long, n long")
    # a few rows for each block and code reach the aggregation; a code's list has one small number for each block
    asked = asked.repartition("code").groupBy("code").agg(F.sum("n").alias("n"), F.collect_set("block").alias("blocks"))
    asked = cut(asked, "counts")
    words, grams = asked.where("code < 0"), asked.where("code >= 0")
    total = words.agg(F.coalesce(F.sum("n"), F.lit(0)).alias("tokens"), F.count_if(F.col("n") > 0).alias("distinct")).first()
    ends = texts.where(~F.col("held_out")).count()
    train_tokens, distinct = total["tokens"] + ends, total["distinct"] + (ends > 0)
    # contexts that share their last two bytes meet in one task: 256^(depth - 1) codes at most, in practice thousands
    tree = grams.select("code", "n").repartition(F.shiftright("code", 8).bitwiseAND(F.lit(0xFFFF)))
    top = tree.mapInArrow(_shallow(depth), "key long, n0 double, n1 double, below double").groupBy("key").agg(*[F.sum(c).alias(c) for c in ("n0", "n1", "below")])
    sums = np.zeros((3, 1 << 16))
    for r in top.collect():  # 256 x 255 rows at most
        sums[:, r["key"]] = r["n0"], r["n1"], r["below"]
    one = Nodes(*sums)
    root = Nodes(*(x.reshape(256, 256).sum(0) for x in (sums[0], sums[1], one.log_weighted)))
    held = spark.sparkContext.broadcast((one.one, one.own, root.one, root.own))
    values = tree.mapInArrow(_values(depth, held), "code long, value double")
    known = grams.select("code", "blocks").join(values, "code").unionByName(words.select("code", "blocks", F.col("n").cast("double").alias("value")))
    answers = known.select("code", "blocks", "value").mapInArrow(_answers, "block int, codes binary, values binary")
    return texts.groupBy("block").cogroup(answers.groupBy("block")).applyInArrow(_scored(depth, train_tokens, distinct, ends), _OUT)


def op1_ctw_score(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score(table(spark, sf_dir, "documents"), stored=True)


SQL = None
