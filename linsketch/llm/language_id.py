"""Language identification with a blended-spectrum string kernel.

k(s, t) = |G(s) & G(t)| / sqrt(|G(s)| |G(t)|) over the exact sets of folded byte 1- to 3-grams (presence only).
Nystroem landmarks turn it into a short feature vector, one-versus-rest kernel ridge regression gives a
score per language, and a batch of texts is scored by matrix products.

The fit reads at most `per_language` learnable documents of each language (those of smallest id hash); every
row is scored over its whole text.  Defined results: `und` with score 0 for a null text or one without a letter,
and for every row if nothing can be learned; rows that repeat an id are judged one by one; other columns, whatever their
names, are left behind.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import crc_mod, each_batch, table
from .textkernel import _FOLD, text_buffers

GRAMS = 256 + (1 << 16) + (1 << 24)  # one, two and three bytes, told apart exactly
PIECE = 1 << 21
_ALPHA = np.zeros(256, dtype=bool)
_ALPHA[65:91] = _ALPHA[97:123] = True
_stamp: list[np.ndarray] = []  # per worker: the last place of every gram, 64 MB


def grams(data: np.ndarray) -> np.ndarray:
    """The distinct 1- to 3-grams of one text, as numbers below GRAMS."""
    c = _FOLD[data].astype(np.int32)
    two = c[:-1] << 8 | c[1:]
    code = np.concatenate([c, two + 256, (two[:-1] << 8 | c[2:]) + (256 + (1 << 16))]) if len(c) > 1 else c
    if len(code) < 256:
        return np.unique(code)
    if not _stamp:
        _stamp.append(np.zeros(GRAMS, dtype=np.int32))
    place = np.arange(len(code), dtype=np.int32)
    _stamp[0][code] = place
    return code[_stamp[0][code] == place]


def gram_sets(data: np.ndarray, at: np.ndarray) -> list[np.ndarray]:
    return [grams(data[a:b]) for a, b in zip(at[:-1].tolist(), at[1:].tolist(), strict=True)]


@dataclass
class SpectrumModel:
    """Landmarks as a table of grams x landmarks; a text's kernels are the sums of its grams' rows."""

    languages: list[str]
    codes: np.ndarray
    holds: np.ndarray
    size: np.ndarray
    weight: np.ndarray

    @classmethod
    def of(cls, languages: list[str], landmarks: list[np.ndarray]) -> SpectrumModel:
        codes = np.unique(np.concatenate([*landmarks, np.zeros(0, np.int32)])).astype(np.int32)
        holds = np.zeros((len(codes) + 1, len(landmarks)), dtype=np.float32)  # the last row stands for all other grams
        for j, g in enumerate(landmarks):
            holds[np.searchsorted(codes, g), j] = 1
        return cls(languages, codes, holds, np.array([max(1, len(g)) for g in landmarks], dtype=np.float32), np.zeros(0))

    def kernel(self, sets: list[np.ndarray]) -> np.ndarray:
        out = np.zeros((len(sets), len(self.size)), dtype=np.float32)
        for i, g in enumerate(sets):
            if len(g) and len(self.codes):
                row = np.minimum(np.searchsorted(self.codes, g), len(self.codes) - 1)
                mine = row[self.codes[row] == g]
                out[i] = np.ones(len(mine), np.float32) @ self.holds[mine] / np.sqrt(len(g) * self.size)
        return out

    def outputs(self, sets: list[np.ndarray]) -> np.ndarray:
        k = self.kernel(sets)
        return np.column_stack([k, np.ones(len(k), np.float32)]) @ self.weight


def fit(texts: list[str], langs: list[str], n_landmarks: int = 96, ridge: float = 1e-2) -> SpectrumModel | None:
    languages = sorted(set(langs))
    if not languages:
        return None
    x = [g for t in texts for g in gram_sets(*text_buffers(pa.array([t])))]
    y = np.array([languages.index(v) for v in langs])
    per = max(1, n_landmarks // len(languages))
    marks = np.concatenate([np.flatnonzero(y == c)[:per] for c in range(len(languages))])
    model = SpectrumModel.of(languages, [x[i] for i in marks])
    values, vectors = np.linalg.eigh(model.kernel([x[i] for i in marks]).astype(np.float64))
    root = vectors / np.sqrt(np.maximum(values, 1e-6))
    phi = np.column_stack([model.kernel(x) @ root, np.ones(len(x))])
    target = np.where(y[:, None] == np.arange(len(languages)), 1.0, -1.0)
    share = 1.0 / np.bincount(y, minlength=len(languages))[y]
    solved = np.linalg.solve((phi * share[:, None]).T @ phi + ridge * np.eye(phi.shape[1]), (phi * share[:, None]).T @ target)
    model.weight = np.vstack([root @ solved[:-1], solved[-1:]]).astype(np.float32)
    return model


def training_rows(docs: DataFrame, learnable: Column, per_language: int) -> tuple[list[str], list[str]]:
    ids = docs.where(learnable & F.col("lang").isNotNull() & F.col("text").isNotNull() & F.col("doc_id").isNotNull()).select("doc_id", "lang")
    rank = F.row_number().over(Window.partitionBy("lang").orderBy(F.xxhash64("doc_id"), "doc_id"))
    ids = ids.withColumn("rank", rank).where(F.col("rank") <= per_language).select("doc_id", "lang").distinct()
    got = docs.select("doc_id", "lang", "text").join(F.broadcast(ids), ["doc_id", "lang"]).orderBy(F.xxhash64("doc_id"), "text").toArrow()
    return got["text"].to_pylist(), got["lang"].to_pylist()


def identify(docs: DataFrame, learnable: Column, per_language: int = 200) -> DataFrame:
    model = fit(*training_rows(docs, learnable, per_language))

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        data, at = text_buffers(batch["text"])
        name, score, row = ["und"] * batch.num_rows, np.zeros(batch.num_rows), 0
        while row < batch.num_rows and model is not None:
            stop = max(row + 1, int(np.searchsorted(at, at[row] + PIECE, "right")) - 1)
            part, where = data[at[row] : at[stop]], at[row : stop + 1] - at[row]
            out = model.outputs(gram_sets(part, where))
            seen = np.concatenate([[0], np.cumsum(_ALPHA[part])])
            letters = seen[where[1:]] > seen[where[:-1]]
            for i in np.flatnonzero(~letters):
                letters[i] = any(c.isalpha() for c in part[where[i] : where[i + 1]].tobytes().decode("utf-8", "replace"))
            best = out.argmax(1)
            for i in np.flatnonzero(letters):
                name[row + i] = model.languages[best[i]]
            score[row:stop] = np.where(letters, (np.clip(out[np.arange(len(out)), best], -1, 1) + 1) / 2, 0.0)
            row = stop
        return pa.RecordBatch.from_arrays([batch["doc_id"], batch["held_out"], pa.array(name), pa.array(score)], ["doc_id", "held_out", "lang_pred", "score"])

    return each_batch(docs.select("doc_id", (~learnable).alias("held_out"), "text"), run, "doc_id long, held_out boolean, lang_pred string, score double")


def op8_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    return identify(table(spark, sf_dir, "documents"), crc_mod(F.col("doc_id"), 5) != 0)
