"""Benchmark decontamination by pigeonhole edit matching.

A test item of m normalised bytes may be met with up to k = floor(rate * m) edits.  It is cut into k + 1
pieces; an occurrence with at most k edits leaves one piece untouched.  Rolling fingerprints find
every exact piece hit, the q-gram lemma discards hits whose surroundings can't hold the item, and Myers' bit-parallel
distance decides the rest.  Normalised: A-Z folded, runs of white space as one space, none at the ends.

Defined results: one row per (document, item) with its least number of edits and where the best match
ends; items and documents that are null or empty meet nothing; items under `short` bytes allow no
edits; items or documents that repeat an id are rows of their own; other columns, whatever their names, are left behind
(by `drop_contaminated` kept).  The item list is small next to the corpus: its total size is checked before it is sent to
the tasks, in slices; beyond 512 MB of items there is an error, and the list has to be worked off in several calls.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import each_batch, table
from .textkernel import _BYTE_CODE, _FOLD, _IS_SPACE, _power_tables, mix64, text_buffers

Q = 4
SLICE_BYTES = 8 << 20
PIECE = 1 << 19


def normalise(data: np.ndarray, at: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    space = _IS_SPACE[data]
    before = np.concatenate([[True], space[:-1]]) if len(space) else space
    before[at[(at > 0) & (at < len(data))]] = True
    keep = ~(space & before)
    out = _FOLD[data[keep]]
    out[space[keep]] = 0x20
    return out, np.concatenate([[0], np.cumsum(keep)])[at]


def normal_bytes(text: str | None) -> bytes:
    data, _ = normalise(*text_buffers(pa.array([text], pa.string())))
    return data.tobytes().rstrip(b" ")


def myers(pattern: bytes, text: bytes) -> tuple[int, int]:
    """Least edits of `pattern` against any part of `text`, and the end of the first best part."""
    m = len(pattern)
    peq: dict[int, int] = {}
    for i, c in enumerate(pattern):
        peq[c] = peq.get(c, 0) | 1 << i
    full, high = (1 << m) - 1, 1 << (m - 1)
    up, down, score, best, where = full, 0, m, m, 0
    for j, c in enumerate(text):
        eq = peq.get(c, 0)
        diagonal = (((eq & up) + up) ^ up) | eq | down
        plus = down | ~(diagonal | up) & full
        minus = up & diagonal
        if plus & high:
            score += 1
        elif minus & high:
            score -= 1
        plus, minus = (plus << 1) & full, (minus << 1) & full
        up = minus | ~(diagonal | plus) & full
        down = plus & diagonal
        if score < best:
            best, where = score, j + 1
    return best, where


def _grams(data: np.ndarray) -> np.ndarray:
    code = np.zeros(len(data), dtype=np.uint32)
    n = max(0, len(data) - Q + 1)
    for i in range(Q):
        code[:n] = code[:n] * np.uint32(0x01000193) + data[i : i + n] + np.uint32(1)
    return ((code * np.uint32(2654435761)) >> np.uint32(16)).astype(np.uint16)


@dataclass
class Items:
    ids: list[int]
    text: list[bytes]
    budget: list[int]

    def build(self) -> None:
        pieces = []
        for i, (t, k) in enumerate(zip(self.text, self.budget, strict=True)):
            cuts = np.linspace(0, len(t), k + 2).astype(int)
            pieces += [(i, int(a), int(b - a)) for a, b in zip(cuts[:-1], cuts[1:], strict=True)]
        self.gram = min(p[2] for p in pieces)
        self.item, self.offset, self.size = (np.array(x) for x in zip(*pieces, strict=True))
        key = [_fingerprints(np.frombuffer(self.text[i][a : a + n], np.uint8)) for i, a, n in pieces]
        self.whole = np.array([f(0, n)[()] for f, (_, _, n) in zip(key, pieces, strict=True)], dtype=np.uint64)
        self.head = np.array([f(0, self.gram)[()] for f in key], dtype=np.uint64)
        order = np.argsort(self.head, kind="stable")
        for name in ("item", "offset", "size", "whole", "head"):
            setattr(self, name, getattr(self, name)[order])
        self.bits = np.zeros(1 << 22, dtype=bool)
        self.bits[mix64(self.head) >> np.uint64(42)] = True
        # two bytes for each of an item's q-grams; the flags of all 2**16 exist only while an item is looked at
        self.gram_set = [np.unique(_grams(np.frombuffer(t, np.uint8))[: max(0, len(t) - Q + 1)]) for t in self.text]


def _fingerprints(data: np.ndarray):
    up, down = _power_tables(len(data) + 1)
    sums = np.empty(len(data) + 1, dtype=np.uint64)
    sums[0] = 0
    np.cumsum(_BYTE_CODE[data] * up[:-1], out=sums[1:])

    def of(start, size):
        return (sums[start + size] - sums[start]) * down[start]

    return of


def _find(items: Items, data: np.ndarray, at: np.ndarray) -> list[tuple[int, int, int, int]]:
    """(text number, item number, edits, end) of all items within their budgets."""
    g = items.gram
    if len(data) < g:
        return []
    of = _fingerprints(data)
    start = np.arange(len(data) - g + 1)
    head = of(start, g)
    pos = np.flatnonzero(items.bits[mix64(head) >> np.uint64(42)])
    low, high = np.searchsorted(items.head, head[pos], "left"), np.searchsorted(items.head, head[pos], "right")
    n = high - low
    pos, piece = np.repeat(pos, n), np.repeat(low - np.cumsum(n) + n, n) + np.arange(int(n.sum()))
    fits = pos + items.size[piece] <= len(data)
    pos, piece = pos[fits], piece[fits]
    same = of(pos, items.size[piece]) == items.whole[piece]
    pos, piece = pos[same], piece[same]
    if not len(pos):
        return []
    text = np.searchsorted(at, pos, "right") - 1
    inside = pos + items.size[piece] <= at[text + 1]
    pos, piece, text = pos[inside], piece[inside], text[inside]
    item, begin = items.item[piece], pos - items.offset[piece]
    spots = np.unique(np.column_stack([item, text, begin]), axis=0)
    grams = _grams(data)
    found = []
    for i in np.unique(spots[:, 0]):
        t, k = items.text[i], items.budget[i]
        rows = spots[spots[:, 0] == i]
        a = np.maximum(rows[:, 2] - k, at[rows[:, 1]])
        b = np.minimum(rows[:, 2] + len(t) + k, at[rows[:, 1] + 1])
        need = len(t) - Q + 1 - k * Q
        if need > 0:
            has, keep = np.zeros(1 << 16, dtype=bool), np.zeros(len(rows), dtype=bool)
            has[items.gram_set[i]] = True
            span = np.arange(len(t) + 2 * k)
            for c in range(0, len(rows), 4096):
                where = a[c : c + 4096, None] + span
                hit = has[grams[np.minimum(where, len(data) - 1)]] & (where + Q <= b[c : c + 4096, None])
                keep[c : c + 4096] = hit.sum(1) >= need
            rows, a, b = rows[keep], a[keep], b[keep]
        spans: dict[int, list[list[int]]] = {}
        for x, p, q in zip(rows[:, 1].tolist(), a.tolist(), b.tolist(), strict=True):
            mine = spans.setdefault(x, [])
            if mine and p <= mine[-1][1]:
                mine[-1][1] = max(q, mine[-1][1])
            else:
                mine.append([p, q])
        for x, mine in spans.items():
            best = (k + 1, 0)
            for p, q in mine:
                window = data[p:q].tobytes()
                exact = window.find(t)
                edits, end = (0, exact + len(t)) if exact >= 0 else myers(t, window)
                best = min(best, (edits, int(p + end - at[x])))
            if best[0] <= k:
                found.append((x, int(i), *best))
    return found


def item_slices(items: DataFrame, rate: float = 0.1, short: int = 32) -> list[Items]:
    """The test items on the driver, in slices; their total size is checked first."""
    listed = items.where("item_id IS NOT NULL AND length(text) > 0").select("item_id", "text").distinct()
    if listed.agg(F.coalesce(F.sum(F.octet_length("text")), F.lit(0))).first()[0] > 64 * SLICE_BYTES:
        raise ValueError("the item list is too long to be sent to every task")
    slices: list[Items] = []
    # items of like piece sizes share a slice: the shortest piece sets how much of a text has to match to be looked at
    latest: dict[int, list] = {}
    for r in listed.orderBy("item_id", "text").toLocalIterator():
        t = normal_bytes(r.text)
        if not t:
            continue
        budget = int(rate * len(t)) if len(t) >= short else 0
        kind = min(3, int(len(t) // (budget + 1)).bit_length() - 1)
        part, filled = latest.get(kind, (None, SLICE_BYTES))
        if filled + len(t) > SLICE_BYTES:
            part, filled = Items([], [], []), 0
            slices.append(part)
        latest[kind] = [part, filled + len(t)]
        part.ids.append(r.item_id)
        part.text.append(t)
        part.budget.append(budget)
    for part in slices:
        part.build()
    return slices


def _hits(texts: pa.Array, slices: list[Items]) -> list[tuple[int, int, int, int, int]]:
    """(row, item id, edits, item bytes, end byte in the normalised text)."""
    raw, raw_at = text_buffers(texts)
    out, row = [], 0
    while row < len(texts):
        stop = max(row + 1, int(np.searchsorted(raw_at, raw_at[row] + PIECE, "right")) - 1)
        data, at = normalise(raw[raw_at[row] : raw_at[stop]], raw_at[row : stop + 1] - raw_at[row])
        for part in slices:
            out += [(row + x, part.ids[i], edits, len(part.text[i]), end) for x, i, edits, end in _find(part, data, at)]
        row = stop
    return out


def find_items(docs: DataFrame, items: DataFrame, rate: float = 0.1, short: int = 32) -> DataFrame:
    """(doc_id, item_id, edits, item_bytes, end_byte) for every document and item within the budget."""
    sent = docs.sparkSession.sparkContext.broadcast(item_slices(items, rate, short))

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        found = _hits(batch["text"], sent.value)
        rest = list(zip(*[f[1:] for f in found], strict=True)) if found else [[]] * 4
        kinds = (pa.int64(), pa.int32(), pa.int32(), pa.int64())
        columns = [batch["doc_id"].take(pa.array([f[0] for f in found], pa.int64())), *(pa.array(c, t) for c, t in zip(rest, kinds, strict=True))]
        return pa.RecordBatch.from_arrays(columns, ["doc_id", "item_id", "edits", "item_bytes", "end_byte"])

    return each_batch(docs.select("doc_id", "text"), run, "doc_id long, item_id long, edits int, item_bytes int, end_byte long", "text")


def op5_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    return find_items(table(spark, sf_dir, "documents"), table(spark, sf_dir, "benchmark"))


def drop_contaminated(docs: DataFrame, items: DataFrame) -> DataFrame:
    """The rows of `docs` that hold no test item."""
    sent = docs.sparkSession.sparkContext.broadcast(item_slices(items))

    def keep(batch: pa.RecordBatch) -> pa.RecordBatch:
        stay = np.ones(batch.num_rows, dtype=bool)
        stay[[f[0] for f in _hits(batch["text"], sent.value)]] = False
        return batch.filter(pa.array(stay))

    return each_batch(docs, keep, docs.schema, "text")
