"""Toxicity: a support vector machine on a subsequence string kernel with Nystroem landmarks.

A text is a bag of units: its words without any character that isn't a letter (so `i.d*i-o.t` is one unit), with
runs of one-letter words joined (so `i d i o t` is one).  Between two units the kernel counts common
three-letter subsequences, each weighted by decay**(letters spanned) and spanning at most SPAN letters, so
gaps and inserted letters lower a match without losing it.  A text's similarity to a landmark is
the best of its units; landmarks are the stems that best tell the labelled sentences apart, Nystroem whitening
turns the similarities into features, and a linear hinge-loss machine with a logistic link gives the score.

The fit reads at most `sample` labelled documents (smallest id hash); every document is scored over its whole text.
Defined results: null and empty texts get the score of a text without any similarity; without labelled
rows of both kinds every score is 0.
"""

from __future__ import annotations

from collections import Counter
from collections.abc import Callable
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_mod, each_batch, give_back, table
from .textkernel import _FOLD, Words, mix64, split_words, text_buffers

SPAN = 6
DECAY = 0.7
FLOOR = 0.35
OPENS = 2
COVER = 4
PIECE = 1 << 18
_LETTER = np.zeros(256, dtype=bool)
_LETTER[65:91] = _LETTER[97:123] = _LETTER[128:] = True


def units(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """(letters of all units, offsets of the units, text of each unit); a mark opens each unit."""
    words = split_words(data, at)
    if not len(words.start):
        return np.zeros(0, np.uint8), np.zeros(1, np.int64), np.zeros(0, np.int64)
    letter = _LETTER[data]
    before = np.concatenate([[0], np.cumsum(letter)])
    size = before[words.end] - before[words.start]
    owner = words.owner
    used = size > 0
    size, owner = size[used], owner[used]
    single = size == 1
    joined = np.zeros(len(size), dtype=bool)
    joined[1:] = single[1:] & single[:-1] & (owner[1:] == owner[:-1])
    first = np.flatnonzero(~joined)
    offsets = np.concatenate([[0], np.cumsum(size)])[np.append(first, len(size))]
    letters = np.insert(_FOLD[data[letter]], offsets[:-1], OPENS)
    return letters, offsets + np.arange(len(offsets)), owner[first]


def triples(letters: np.ndarray, offsets: np.ndarray):
    """For every pair of gaps, (unit, code, letters spanned) of the three-letter subsequences inside units."""
    left = np.repeat(offsets[1:], np.diff(offsets)) - np.arange(len(letters))
    code = letters.astype(np.uint32)
    for last in range(2, SPAN):
        ok = np.flatnonzero(left > last)
        for middle in range(1, last):
            yield ok, (code[ok] * np.uint32(65536)) | (code[ok + middle] * np.uint32(256)) | code[ok + last], last + 1


def _unit_norm(sizes: np.ndarray) -> np.ndarray:
    """sqrt of a unit's kernel with itself, repeated subsequences aside."""
    total = np.zeros(len(sizes))
    for last in range(2, SPAN):
        total += np.maximum(0, sizes - last) * (last - 1) * DECAY ** (2 * (last + 1))
    return np.sqrt(np.maximum(total, DECAY**6))


@dataclass
class KernelModel:
    landmarks: list[bytes]
    weight: np.ndarray = None
    bias: float = 0.0
    slope: float = 1.0
    shift: float = 0.0

    def __post_init__(self) -> None:
        flat = np.frombuffer(b"".join(self.landmarks), np.uint8)
        at = np.concatenate([[0], np.cumsum([len(z) for z in self.landmarks])]).astype(np.int64)
        owner = np.repeat(np.arange(len(self.landmarks)), np.diff(at))
        rows: dict[int, np.ndarray] = {}
        for pos, code, span in triples(flat, at):
            for i, c in zip(owner[pos].tolist(), code.tolist(), strict=True):
                rows.setdefault(c, np.zeros(len(self.landmarks)))[i] += DECAY**span
        self.codes = np.array(sorted(rows), dtype=np.uint32)
        self.values = np.array([rows[c] for c in sorted(rows)])
        self.values /= np.maximum(np.sqrt((self.values**2).sum(0)), 1e-12)
        self.known = np.zeros(1 << 20, dtype=bool)
        self.known[self._slot(self.codes)] = True
        self.known_set = self.codes

    @staticmethod
    def _slot(code: np.ndarray) -> np.ndarray:
        return (code * np.uint32(2654435761)) >> np.uint32(12)

    def unit_kernel(self, letters: np.ndarray, offsets: np.ndarray) -> np.ndarray:
        """units x landmarks, each in about [0, 1]."""
        n = len(offsets) - 1
        out = np.zeros((n, len(self.landmarks)))
        unit = np.repeat(np.arange(n), np.diff(offsets))
        pairs, weights = [], []
        for pos, code, span in triples(letters, offsets):
            hit = np.flatnonzero(self.known[self._slot(code)])
            row = np.searchsorted(self.codes, code[hit])
            row[row == len(self.codes)] = 0
            same = self.codes[row] == code[hit]
            pairs.append(unit[pos[hit[same]]] * len(self.codes) + row[same])
            weights.append(np.full(int(same.sum()), DECAY**span))
        pair = np.concatenate(pairs) if pairs else np.zeros(0, np.int64)
        order = np.argsort(pair // len(self.codes), kind="stable")
        pair, weight = pair[order], np.concatenate(weights)[order] if pairs else np.zeros(0)
        for a in range(0, len(pair), 1 << 19):
            p = pair[a : a + (1 << 19)]
            u, first = np.unique(p // len(self.codes), return_index=True)
            out[u] += np.add.reduceat(self.values[p % len(self.codes)] * weight[a : a + (1 << 19), None], first, axis=0)
        return out / _unit_norm(np.diff(offsets))[:, None]

    def similarities(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        """texts x 3 landmarks: of the units' kernels above FLOOR the largest, the log of the sum, and the mean."""
        n, m = len(at) - 1, len(self.landmarks)
        best, total = np.zeros((n, m)), np.zeros((n, m))
        letters, offsets, owner = units(data, at)
        if not len(owner):
            return np.hstack([best, total, total])
        hashes = Words(letters, offsets, offsets[:-1], offsets[1:], offsets).hashes(fold=False)
        _, first, inverse = np.unique(mix64(hashes), return_index=True, return_inverse=True)
        size = np.diff(offsets)[first]
        ends = np.cumsum(size)
        spot = np.repeat(offsets[first] - (ends - size), size) + np.arange(int(ends[-1]))
        k = np.maximum(0, self.unit_kernel(letters[spot], np.concatenate([[0], ends])) - FLOOR)
        use = np.flatnonzero((k > 0).any(1)[inverse])
        if len(use):
            row, begin = np.unique(owner[use], return_index=True)
            hit = k[inverse[use]]
            best[row] = np.maximum.reduceat(hit, begin, axis=0)
            total[row] = np.add.reduceat(hit, begin, axis=0)
        count = np.maximum(1, np.bincount(owner, minlength=n))
        return np.hstack([best, np.log1p(total), 50 * total / (20 + count)[:, None]])

    def score(self, data: np.ndarray, at: np.ndarray) -> np.ndarray:
        margin = self.similarities(data, at) @ self.weight + self.bias
        return 1 / (1 + np.exp(-np.clip(self.slope * margin + self.shift, -40, 40)))


def choose_landmarks(bag_of: Callable[[int], set[bytes]], y: np.ndarray, most: int) -> list[bytes]:
    """Stems (units and their first letters) chosen one after another by the toxic texts they newly tell apart."""
    def stems(bag: set[bytes]) -> set[bytes]:
        return {u[:n] for u in bag for n in (5, 6, 7, 8, 9, len(u)) if 5 <= n <= min(len(u), 24)}

    bad, good = Counter(), Counter()
    for i in np.flatnonzero(y == 1):
        bad.update(stems(bag_of(i)))
    bad = Counter({s: n for s, n in bad.items() if n >= 3})
    for i in np.flatnonzero(y == 0):
        good.update(s for s in stems(bag_of(i)) if s in bad)
    able = {s for s, n in bad.items() if n * len(y) > 4 * good[s] * max(1, int(y.sum()))}
    open_rows = [[stems(bag_of(i)) & able, COVER] for i in np.flatnonzero(y == 1)]
    chosen: list[bytes] = []
    worth = {s: np.log((bad[s] + 0.5) / (good[s] + 0.5) * (y == 0).sum() / max(1, y.sum())) for s in able}
    while len(chosen) < most and open_rows:
        gain = Counter()
        for r, _ in open_rows:
            gain.update(r)
        best = max(((g * worth[s], len(s), s) for s, g in gain.items()), default=(0, 0, b""))
        if best[0] <= 4:
            break
        chosen.append(best[2])
        for r in open_rows:
            if best[2] in r[0]:
                r[0].discard(best[2])
                r[1] -= 1
        open_rows = [r for r in open_rows if r[1]]
    return chosen


def fit(texts: list[str], labels: list[int], landmarks: int = 48, epochs: int = 600) -> KernelModel | None:
    y = np.array(labels)
    if not len(y) or y.min() == y.max():
        return None

    def bag_of(i: int) -> set[bytes]:  # made when asked for: all bags at once would fill the driver
        letters, offsets, _ = units(*text_buffers(pa.array([texts[i]], pa.string())))
        raw = letters.tobytes()
        return {raw[a:b] for a, b in zip(offsets[:-1].tolist(), offsets[1:].tolist(), strict=True)}

    chosen = choose_landmarks(bag_of, y, landmarks)
    if not chosen:
        return None
    model = KernelModel(chosen)
    k = np.concatenate([model.similarities(*text_buffers(pa.array([t], pa.string()))) for t in texts])
    flat = np.frombuffer(b"".join(chosen), np.uint8)
    gram = model.unit_kernel(flat, np.concatenate([[0], np.cumsum([len(z) for z in chosen])]))
    values, vectors = np.linalg.eigh((gram + gram.T) / 2)
    root = (vectors / np.sqrt(np.maximum(values, 1e-2))) @ vectors.T
    whole = np.kron(np.eye(3), root)
    phi = k @ whole
    sign, share = np.where(y == 1, 1.0, -1.0), np.where(y == 1, 0.5 / y.mean(), 0.5 / (1 - y.mean()))
    w, b, reg = np.zeros(phi.shape[1]), 0.0, 1e-4
    for step in range(1, epochs + 1):
        inside = (sign * (phi @ w + b) < 1) * share * sign
        rate = 8.0 / np.sqrt(step)
        w -= rate * (reg * w - phi.T @ inside / len(y))
        b += rate * 0.2 * inside.mean()
    margin, target = phi @ w + b, np.where(y == 1, (y.sum() + 1) / (y.sum() + 2), 1 / ((y == 0).sum() + 2))
    slope, shift = 1.0, 0.0
    for _ in range(100):  # Newton steps of the logistic link
        p = 1 / (1 + np.exp(-np.clip(slope * margin + shift, -40, 40)))
        x = np.column_stack([margin, np.ones(len(margin))])
        hess = x.T @ (x * (p * (1 - p))[:, None]) + 1e-6 * np.eye(2)
        slope, shift = np.array([slope, shift]) + np.clip(np.linalg.solve(hess, x.T @ (target - p)), -2, 2)
    model.weight, model.bias, model.slope, model.shift = whole @ w, b, slope, shift
    give_back()
    return model


def training_rows(docs: DataFrame, labels: DataFrame, learnable: Column, sample: int) -> tuple[list[str], list[int]]:
    marks = labels.where("doc_id IS NOT NULL AND toxic IS NOT NULL").groupBy("doc_id").agg(F.max("toxic").alias("toxic"))
    ids = marks.where(learnable).orderBy(F.xxhash64("doc_id"), "doc_id").limit(sample)
    got = docs.select("doc_id", "text").join(F.broadcast(ids), "doc_id").orderBy(F.xxhash64("doc_id"), "text").toArrow()
    give_back()
    return [t or "" for t in got["text"].to_pylist()], [int(v > 0) for v in got["toxic"].to_pylist()]


def score_toxicity(docs: DataFrame, labels: DataFrame, learnable: Column, sample: int = 4000) -> DataFrame:
    """`docs` rows as (doc_id, held_out, score, predicted)."""
    model = fit(*training_rows(docs, labels, learnable, sample))

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        score = _scores(batch["text"], model)
        return pa.RecordBatch.from_arrays([batch["doc_id"], batch["held_out"], pa.array(score), pa.array((score >= 0.5).astype(np.int32))], ["doc_id", "held_out", "score", "predicted"])

    return each_batch(docs.select("doc_id", (~learnable).alias("held_out"), "text"), run, "doc_id long, held_out boolean, score double, predicted int", "text", 4 << 20)


def _scores(texts: pa.Array, model: KernelModel | None) -> np.ndarray:
    data, at = text_buffers(texts)
    score, row = np.zeros(len(texts)), 0
    while row < len(texts) and model is not None:
        stop = max(row + 1, int(np.searchsorted(at, at[row] + PIECE, "right")) - 1)
        score[row:stop] = model.score(data[at[row] : at[stop]], at[row : stop + 1] - at[row])
        row = stop
    return score


def op3_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_toxicity(table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels"), crc_mod(F.col("doc_id"), 5) != 0)


def drop_toxic(docs: DataFrame, labels: DataFrame, learnable: Column, sample: int = 4000) -> DataFrame:
    """`docs` without the documents that the model rejects."""
    model = fit(*training_rows(docs, labels, learnable, sample))

    def keep(batch: pa.RecordBatch) -> pa.RecordBatch:
        return batch.filter(pa.array(_scores(batch["text"], model) < 0.5))

    return each_batch(docs, keep, docs.schema, "text", 4 << 20)
