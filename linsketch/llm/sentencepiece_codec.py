"""SentencePiece encoding and decoding on an Aho-Corasick automaton over the pieces.

One left-to-right pass visits every match through the automaton's output links and relaxes the best state of
the position where it ends.  Two relaxations share the pass: `score` keeps the largest sum of piece scores
(unigram models), `merge` keeps the one last piece that the merge order of a BPE model allows, by testing
each link against the best last piece of the position where it starts.  `merge` gives the ids of the
reference library for BPE models, which a sum of merge ranks can't.

Spaces open a piece and never follow another character inside one, so a text is coded run by run and
each distinct run of a block once.  Characters without a piece fall back to byte pieces.  Defined results: a
null or empty text has no ids; U+2581 in a text is the same as a space, as in the library; ids that are null or out of
range decode to nothing; rows that repeat an id are coded one by one; other columns, whatever their names, are left behind.
"""

from __future__ import annotations

import hashlib

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from .common import each_batch, lists, table
from .textkernel import Words, text_buffers
from .token_counts import distinct_spans, vocabulary_path

MARK = "▁"
_loaded: dict[tuple[str, str], PieceCodec] = {}


class PieceCodec:
    def __init__(self, path: str, relax: str = "merge"):
        import ahocorasick
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        n = model.get_piece_size()
        self.relax = relax
        self.byte_id = np.full(256, model.unk_id(), dtype=np.int32)
        self.id_of: dict[str, int] = {}
        self.rank: dict[str, float] = {}
        self.surface: list[bytes] = []
        for i in range(n):
            piece = model.id_to_piece(i)
            if model.is_byte(i):
                self.byte_id[int(piece[3:5], 16)] = i
                self.surface.append(bytes([int(piece[3:5], 16)]))
            elif model.is_control(i) or model.is_unknown(i):
                self.surface.append(b"")
            else:
                self.id_of[piece], self.rank[piece] = i, model.get_score(i)
                self.surface.append(piece.replace(MARK, " ").encode())
        if any(MARK in p.lstrip(MARK) for p in self.id_of):
            raise ValueError("a piece has a space after another character: texts can't be coded run by run")
        self.lengths = np.array([len(s) for s in self.surface], dtype=np.int64)
        self.starts = np.concatenate([[0], np.cumsum(self.lengths)])
        self.bytes = np.frombuffer(b"".join(self.surface), np.uint8)
        self._pair: dict[tuple[str, str], bool] = {}
        self.automaton = ahocorasick.Automaton()
        for piece in self.id_of:
            if relax == "score" or self._merged(piece) == [piece]:
                self.automaton.add_word(piece, piece)
        self.automaton.make_automaton()

    def _merged(self, text: str) -> list[str]:
        """Merge order of a BPE model: the best-ranked adjacent pair first, leftmost on ties."""
        parts = list(text)
        while len(parts) > 1:
            ranks = [self.rank.get(a + b, -np.inf) for a, b in zip(parts, parts[1:], strict=False)]
            best = max(ranks)
            if best == -np.inf:
                break
            at = ranks.index(best)
            parts[at : at + 2] = [parts[at] + parts[at + 1]]
        return parts

    def _fits(self, left: str, right: str) -> bool:
        known = self._pair.get((left, right))
        if known is None:
            if len(self._pair) > 400_000:
                self._pair.clear()
            known = self._pair[left, right] = self._merged(left + right) == [left, right]
        return known

    def run_ids(self, run: bytes) -> list[int]:
        text = run.decode("utf-8", "replace").replace(" ", MARK)
        last: list[str | None] = [None] * (len(text) + 1)
        best = [0.0] + [-np.inf] * len(text)
        done = 0
        for end, piece in self.automaton.iter(text):
            end += 1
            while done < end - 1:  # positions without a piece are crossed by bytes
                done += 1
                if last[done] is None:
                    last[done], best[done] = "", best[done - 1]
            begin = end - len(piece)
            if self.relax == "score":
                if best[begin] + self.rank[piece] > best[end]:
                    last[end], best[end] = piece, best[begin] + self.rank[piece]
            elif last[end] is None and (begin == 0 or not last[begin] or self._fits(last[begin], piece)):
                last[end] = piece
        ids: list[int] = []
        at = len(text)
        while at:
            piece = last[at]
            if piece:
                ids.append(self.id_of[piece])
                at -= len(piece)
            else:
                ids.extend(self.byte_id[b] for b in reversed(text[at - 1].replace(MARK, " ").encode()))
                at -= 1
        return ids[::-1]

    def encode_column(self, column: pa.Array) -> tuple[np.ndarray, np.ndarray]:
        """(ids of all rows, offsets of the rows)."""
        per_row, index, runs = distinct_spans(column, split_runs)
        coded = [self.run_ids(r) for r in runs]
        size = np.array([len(c) for c in coded], dtype=np.int64)
        start = np.concatenate([[0], np.cumsum(size)])
        flat = np.fromiter((i for c in coded for i in c), np.int32, int(start[-1]))
        ends = np.concatenate([[0], np.cumsum(size[index])])
        rows = ends[np.concatenate([[0], np.cumsum(per_row)])]
        out = np.empty(int(ends[-1]), dtype=np.int32)
        for a in range(0, len(index), 1 << 18):
            part, n = index[a : a + (1 << 18)], size[index[a : a + (1 << 18)]]
            shift = np.repeat(start[part] - (ends[a : a + len(part)] - ends[a]), n)
            out[ends[a] : ends[a + len(part)]] = flat[shift + np.arange(len(shift))]
        return out, rows

    def decode_ids(self, ids: np.ndarray) -> np.ndarray:
        """The bytes of a sequence of ids, the leading space of a text included."""
        n = self.lengths[ids]
        ends = np.cumsum(n)
        return self.bytes[np.repeat(self.starts[ids] - (ends - n), n) + np.arange(int(ends[-1]) if len(ends) else 0)]


def split_runs(data: np.ndarray, text_at: np.ndarray) -> Words:
    """Runs of spaces with the non-spaces that follow; every non-empty text first gets one more space."""
    filled = np.flatnonzero(np.diff(text_at))
    wide = np.insert(data, text_at[filled], 0x20)
    at = text_at + np.concatenate([[0], np.cumsum(np.diff(text_at) > 0)])
    space = wide == 0x20
    begins = space.copy()
    begins[1:] &= ~space[:-1]
    begins[at[:-1][filled]] = True
    start = np.flatnonzero(begins)
    return Words(wide, at, start, np.append(start[1:], len(wide)) if len(start) else start, np.searchsorted(start, at))


def codec(path: str, relax: str = "merge") -> PieceCodec:
    if (path, relax) not in _loaded:
        _loaded[path, relax] = PieceCodec(path, relax)
    return _loaded[path, relax]


def _forget() -> None:
    _loaded.clear()


def encode(docs: DataFrame, path: str, relax: str = "merge") -> DataFrame:
    """(doc_id, ids array<int>)."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids, at = codec(path, relax).encode_column(batch["text"])
        return pa.RecordBatch.from_arrays([batch["doc_id"], lists(ids, at, pa.int32())], ["doc_id", "ids"])

    return each_batch(docs.select("doc_id", "text"), run, "doc_id long, ids array<int>", "text", 16 << 20)


def decode(coded: DataFrame, path: str) -> DataFrame:
    """(doc_id, text) from (doc_id, ids); null ids give a null text."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        model = codec(path)
        texts = []
        for ids in batch["ids"].to_pylist():
            used = None if ids is None else np.array([i for i in ids if i is not None and 0 <= i < len(model.lengths)], dtype=np.int32)
            texts.append(None if used is None else model.decode_ids(used).tobytes()[1:].decode("utf-8", "replace"))
        return pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(texts, pa.string())], ["doc_id", "text"])

    return each_batch(coded.select("doc_id", "ids"), run, "doc_id long, text string")


def digest(docs: DataFrame, path: str, block: int = 16 << 20, forget: bool = False, with_ids: bool = False) -> DataFrame:
    """(doc_id, n_pieces, ids_sha256 over little-endian int32 ids, round_trip[, ids]) with the ids decoded again.
    forget drops the automaton at the end of each task, where other work follows in the same workers."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        model = codec(path)
        ids, at = model.encode_column(batch["text"])
        data, text_at = text_buffers(batch["text"])
        shas, same = [], []
        for i, (a, b) in enumerate(zip(at[:-1].tolist(), at[1:].tolist(), strict=True)):
            shas.append(hashlib.sha256(ids[a:b].astype("<i4").tobytes()).hexdigest())
            same.append(np.array_equal(model.decode_ids(ids[a:b])[1:], data[text_at[i] : text_at[i + 1]]))
        own = [lists(ids, at, pa.int32())] if with_ids else []
        return pa.RecordBatch.from_arrays([batch["doc_id"], pa.array(np.diff(at)), pa.array(shas, pa.string()), pa.array(same), *own], ["doc_id", "n_pieces", "ids_sha256", "round_trip"] + ["ids"] * with_ids)

    schema = "doc_id long, n_pieces long, ids_sha256 string, round_trip boolean" + ", ids array<int>" * with_ids
    return each_batch(docs.select("doc_id", "text"), run, schema, "text", block, _forget if forget else None)


def op10_sentencepiece(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest(table(spark, sf_dir, "documents"), vocabulary_path("piece_bpe_32k.model"))
