"""Language identification by hierarchical discrimination.

A linear classifier per family chooses the language family; inside it, one-versus-one linear support vector machines
separate the related languages. Features are relative frequencies of the byte pairs and triples of the whole text.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass
from itertools import combinations

import numpy as np
import pandas as pd
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import table

#: Families of common languages. A language that is not listed is a family of its own.
FAMILIES = {
    "germanic": "af da de en fy is lb nb nl nn no sv yi",
    "romance": "ca es fr gl it la oc pt ro",
    "slavic": "be bg bs cs hr mk pl ru sk sl sr uk",
    "baltic": "lt lv",
    "celtic": "br cy ga gd",
    "uralic": "et fi hu",
    "turkic": "az kk tr tt uz",
    "indic": "bn gu hi mr ne pa ur",
    "semitic": "am ar he mt",
    "austronesian": "id jv ms tl",
}
#: Bounds of the training sample: languages and distinct texts of each; and the size of the hashed feature space.
MAX_LANGS, ROWS_PER_LANG, DIM = 200, 600, 1 << 13
#: The sample takes the least digests under this salt.
SALT = 10


def family_of(lang: str) -> str:
    return next((f for f, langs in FAMILIES.items() if lang.split("-")[0].lower() in langs.split()), f"only {lang}")


def has_letter(text: str | None) -> bool:
    return text is not None and any(map(str.isalpha, text))


def _features(text: str) -> np.ndarray:
    """Feature number of each byte pair and each byte triple of the lower-case text between spaces."""
    b = np.frombuffer(f" {text.lower()} ".encode("utf-8", "replace"), dtype=np.uint8).astype(np.uint32)
    pair = b[:-1] * np.uint32(257) + b[1:]
    triple = pair[:-1] * np.uint32(263) + b[2:] * np.uint32(65599)
    spread = np.concatenate([pair * np.uint32(2654435761), (triple + np.uint32(97)) * np.uint32(2246822519)])
    return spread >> np.uint32(32 - DIM.bit_length() + 1)


def _svm(x: np.ndarray, y: np.ndarray, c: float = 300.0, rounds: int = 300) -> tuple[np.ndarray, float]:
    """Weights and bias of a linear machine with squared hinge loss by accelerated gradient steps; both classes weigh the same. No copy of ``x`` is made."""
    weight = np.where(y > 0, 0.5 / max(1, (y > 0).sum()), 0.5 / max(1, (y < 0).sum())).astype(np.float32)
    w, bias = np.zeros(x.shape[1], np.float32), 0.0
    z, zb, step, t = w.copy(), bias, 1.0 / (1 + 2 * c * float((weight * (np.einsum("ij,ij->i", x, x) + 1)).sum())), 1.0
    for _ in range(rounds):
        pull = weight * y * np.maximum(0, 1 - y * (x @ z + np.float32(zb)))
        new, new_bias = z - np.float32(step) * (z - np.float32(2 * c) * (pull @ x)), zb - step * (zb - 2 * c * float(pull.sum()))
        t, last = (1 + (1 + 4 * t * t) ** 0.5) / 2, t
        z, zb = new + np.float32((last - 1) / t) * (new - w), new_bias + (last - 1) / t * (new_bias - bias)
        w, bias = new, new_bias
    return w, bias


@dataclass
class Model:
    """Weights of a few kilobytes for each classifier: one per family (none if there is one) and one per pair inside a family."""

    families: list[str]
    members: dict[str, list[str]]
    heads: list[tuple]
    weights: np.ndarray  # a column for each head
    bias: np.ndarray

    def score(self, text: str) -> tuple[str, float]:
        found = np.bincount(_features(text), minlength=DIM)
        margins = found @ self.weights / found.sum() + self.bias
        at = {h: 2.0 * m for h, m in zip(self.heads, margins, strict=True)}
        family, sure = self.families[0], 1.0
        if len(self.families) > 1:
            power = np.array([at["family", f] for f in self.families])
            power = np.exp(power - power.max())
            family, sure = self.families[int(power.argmax())], float(power.max() / power.sum())
        langs = self.members[family]
        if len(langs) == 1:
            return langs[0], sure
        wins = dict.fromkeys(langs, 0.0)
        for a, b in combinations(langs, 2):
            p = 1 / (1 + np.exp(-np.clip(at["pair", a, b], -50, 50)))
            wins[a] += p
            wins[b] += 1 - p
        best = max(langs, key=lambda k: (wins[k], k))
        return best, float(np.clip(sure * wins[best] / (len(langs) - 1), 0, 1))


def fit(x: np.ndarray, langs: list[str]) -> Model:
    """Fits on a row of feature frequencies for each text; ``x`` is overwritten."""
    known = sorted(set(langs))
    members: dict[str, list[str]] = {}
    for lang in known:
        members.setdefault(family_of(lang), []).append(lang)
    families = sorted(members)
    scale = 1 / (x.std(0) + 1e-4)
    mean = x.mean(0)
    x -= mean
    x *= (scale / DIM**0.5).astype(np.float32)
    own = np.array(langs)
    kin = np.array([family_of(k) for k in langs])
    heads, columns = [], []
    if len(families) > 1:
        for f in families:
            heads.append(("family", f))
            columns.append(_svm(x, np.where(kin == f, 1, -1).astype(np.float32)))
    for f in families:
        for a, b in combinations(members[f], 2):
            rows = (own == a) | (own == b)
            heads.append(("pair", a, b))
            columns.append(_svm(x[rows], np.where(own[rows] == a, 1, -1).astype(np.float32)))
    folded = np.array([w for w, _ in columns], dtype=np.float64).reshape(len(heads), DIM) * scale / DIM**0.5
    return Model(families, members, heads, np.ascontiguousarray(folded.T, dtype=np.float32), np.array([b for _, b in columns]) - folded @ mean)


def sample(rows: DataFrame) -> DataFrame:
    """(lang, digest) of the texts to learn from: ROWS_PER_LANG of a language, or all its distinct texts if they are fewer.

    Copies of a text are one text. Tasks pass on ROWS_PER_LANG rows of a language at most before they are merged.
    """
    texts = rows.select("lang", "digest").distinct()
    top = texts.groupBy("lang").agg(F.count("*").alias("n")).orderBy(F.desc("n"), "lang").limit(MAX_LANGS).select("lang")
    least = Window.partitionBy("lang").orderBy(F.xxhash64(F.lit(SALT), "digest"), "digest")
    return texts.join(F.broadcast(top), "lang").withColumn("at", F.row_number().over(least)).where(F.col("at") <= ROWS_PER_LANG).drop("at")


def _frequencies(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """Numbers and relative frequencies of the features of each whole text, at most DIM of them; copies in a task are read once."""
    seen = set()  # no more than the sample has texts
    for batch in batches:
        out: list[list] = [[], [], [], []]
        for lang, digest, text in zip(batch.column("lang").to_pylist(), batch.column("digest").to_pylist(), batch.column("text"), strict=True):
            if (lang, digest) in seen or not has_letter(t := text.as_py()):
                continue
            seen.add((lang, digest))
            found = _features(t)
            n = np.bincount(found, minlength=DIM)
            at = np.flatnonzero(n)
            for column, value in zip(out, (lang, digest, at.astype(np.uint16).tobytes(), (n[at] / len(found)).astype(np.float32).tobytes()), strict=True):
                column.append(value)
        kinds = (pa.string(), pa.binary(), pa.binary(), pa.binary())
        yield pa.RecordBatch.from_arrays([pa.array(c, k) for c, k in zip(out, kinds, strict=True)], ["lang", "digest", "at", "share"])


def train(labelled: DataFrame, text_col: str = "text", lang_col: str = "lang") -> Model | None:
    """Fits on min(ROWS_PER_LANG, its distinct texts) texts of each of the MAX_LANGS languages with the most of them.

    Null languages, null texts and texts without a letter teach nothing. Without a usable row there is no model.
    """
    rows = labelled.select(F.col(text_col).alias("text"), F.col(lang_col).cast("string").alias("lang")).where(F.col("lang").isNotNull() & F.col("text").rlike(r"\p{L}"))
    rows = rows.withColumn("digest", F.unhex(F.sha2("text", 256)))
    some = rows.join(F.broadcast(sample(rows)), ["lang", "digest"]).select("lang", "digest", "text")
    got = some.mapInArrow(_frequencies, "lang string, digest binary, at binary, share binary").dropDuplicates(["lang", "digest"]).collect()
    if not got:
        return None
    got.sort(key=lambda r: (r["lang"], bytes(r["digest"])))
    langs = [r["lang"] for r in got]
    x = np.zeros((len(got), DIM), np.float32)
    for row, r in zip(x, got, strict=True):
        row[np.frombuffer(r["at"], np.uint16)] = np.frombuffer(r["share"], np.float32)
    del got
    return fit(x, langs)


def predictor(spark: SparkSession, model: Model | None):
    """A column function text -> struct(lang_pred, score)."""
    held = spark.sparkContext.broadcast(model)  # (languages per family)^2 x DIM weights at most, whatever the data

    @F.pandas_udf("lang_pred string, score double")
    def predict(texts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        own = held.value
        for batch in texts:
            got = [own.score(t) if own is not None and has_letter(t) else ("und", 0.0) for t in batch]
            yield pd.DataFrame(got, columns=["lang_pred", "score"])

    return predict


def held_out(id_col: str | Column, folds: int = 4) -> Column:
    """True for the rows that nothing is learned from; a null id is never held out."""
    return F.coalesce(F.pmod(F.crc32(F.col(id_col).cast("string") if isinstance(id_col, str) else id_col), F.lit(folds)) == 2, F.lit(False))


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang") -> DataFrame:
    """One row per row of ``docs``: doc_id, held_out, lang_pred, score.

    Learns from the rows that are not held out; only the text is an input of a prediction. ``und`` with score 0 if the
    text is null or has no letter, or if nothing could be learned. Equal texts get equal results; other columns are not read.
    """
    model = train(docs.where(~held_out(id_col)), text_col, lang_col)
    predict = predictor(docs.sparkSession, model)
    out = docs.select(F.col(id_col).alias("doc_id"), held_out(id_col).alias("held_out"), predict(F.col(text_col)).alias("p"))
    return out.select("doc_id", "held_out", "p.lang_pred", "p.score")


def keep_known(docs: DataFrame, text_col: str = "text", lang_col: str = "lang", id_col: str = "doc_id") -> DataFrame:
    """The rows of ``docs`` whose language is identified, with their own columns; rows predicted ``und`` go."""
    model = train(docs.where(~held_out(id_col)), text_col, lang_col)
    predict = predictor(docs.sparkSession, model)
    return docs.where(predict(F.col(text_col))["lang_pred"] != "und")


def op10_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(table(spark, sf_dir, "documents"))


SQL = None
