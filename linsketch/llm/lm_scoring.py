"""Scoring by a gated recurrent language model with a class-factored output.

Words are split by their counts over all training documents.  The HEAD most frequent words (the text end among
them) have output weights of their own: P(class | state) * P(word | class, state), both softmaxes.  All other words
share TAIL surface classes (by their last bytes): P(class | state) * P(word | class), the latter from the counts
of the whole corpus, with the share of words seen once standing for words never seen, so each class still sums to one.

The counts cover all training documents, and so does truncated backpropagation in numpy.  The documents are dealt by a hash
into shards of about SHARD tokens.  The first shard is fitted alone, from the drawn weights; the others follow in ROUNDS
rounds.  In a round each task starts every one of its shards from the weights of the round before, and the results are
averaged by tokens.  Shards and their order follow the rows alone and the sums are integers, so partitions change scores by rounding only.
A document is scored whole: its state is carried from window to window and many documents advance together.  Counts of the DICTIONARY most frequent words travel to the tasks (a fixed number);
all rarer words meet their counts in a join.  Words are told apart by 64-bit fingerprints.

Defined results: a null or empty text is one token, the end; without training rows the model is uniform over
the output units; rows that repeat an id count as documents of their own.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import crc_mod, cut, each_batch, lists, table
from .textkernel import _FOLD, Words, pieces

HEAD, PER_CLASS, TAIL, HIDDEN = 1024, 32, 32, 24
END = HEAD - 1
DICTIONARY = 1 << 18
LANES, STEPS = 96, 24
SHARD, ROUNDS = 1 << 20, 3
BLOCKS = 64  # pieces in which the weights of a shard travel to be added


def tail_class(words: Words) -> np.ndarray:
    """A class in [0, TAIL) from the last two bytes of each folded word."""
    last = _FOLD[words.data[words.end - 1]].astype(np.uint32)
    before = np.where(words.end - words.start > 1, _FOLD[words.data[np.maximum(words.end - 2, 0)]], 0).astype(np.uint32)
    return (((last * np.uint32(257) + before) * np.uint32(2654435761)) >> np.uint32(27)).astype(np.int32)


def word_counts(texts: DataFrame) -> DataFrame:
    """(word, cls, n) over all rows; the text end isn't among them."""

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        got = [(w.hashes(fold=True), tail_class(w)) for _, _, w in pieces(batch["text"])]
        word, first, n = np.unique(np.concatenate([g[0] for g in got]), return_index=True, return_counts=True)
        cls = np.concatenate([g[1] for g in got])[first]
        return pa.RecordBatch.from_arrays([pa.array(word.view(np.int64)), pa.array(cls), pa.array(n)], ["word", "cls", "n"])

    return each_batch(texts.select("text"), run, "word long, cls int, n long", "text", 16 << 20).groupBy("word", "cls").agg(F.sum("n").alias("n"))


@dataclass
class Corpus:
    """What the counts say: totals, the dictionary (sorted by fingerprint) and the tail classes."""

    tokens: int
    distinct: int
    ends: int
    words: np.ndarray
    counts: np.ndarray
    ids: np.ndarray  # output id of dictionary words: below END a head word, -1 a tail word
    log_known: np.ndarray  # per tail class: ln((1 - unseen) / total)
    log_unseen: np.ndarray
    tail: np.ndarray  # per tail class: tokens


def corpus_of(counts: DataFrame, ends: int) -> Corpus:
    # the least count whose words still fit, from a histogram of a bounded number of count ranges
    step = F.floor(F.log2(F.col("n").cast("double")) * 16).cast("int")
    sizes = sorted(counts.groupBy(step.alias("step")).count().collect(), reverse=True)
    fits = np.searchsorted(np.cumsum([r["count"] for r in sizes]), DICTIONARY, "right")
    least = sizes[fits - 1].step if fits else 1 << 20
    top = counts.where(step >= least).toArrow().sort_by([("n", "descending"), ("word", "ascending")])
    word, n, cls = top["word"].to_numpy().view(np.uint64), top["n"].to_numpy(), top["cls"].to_numpy()
    ids = np.full(len(word), -1, dtype=np.int32)
    ids[:END] = np.arange(min(END, len(word)))
    total, once, distinct = np.zeros(TAIL), np.zeros(TAIL), 0
    for r in counts.groupBy("cls").agg(F.sum("n").alias("n"), F.count_if(F.col("n") == 1).alias("once"), F.count("*").alias("v")).collect():
        total[r.cls], once[r.cls], distinct = r.n, r.once, distinct + r.v
    tokens = int(total.sum()) + ends
    head = slice(0, min(END, len(word)))
    total -= np.bincount(cls[head], weights=n[head], minlength=TAIL)
    once -= np.bincount(cls[head], weights=n[head] == 1, minlength=TAIL)
    unseen = (once + 1) / (total + 2)
    order = np.argsort(word)
    return Corpus(tokens, distinct + (ends > 0), ends, word[order], n[order], ids[order], np.log((1 - unseen) / np.maximum(1, total)), np.log(unseen), total)


def output_ids(corpus: Corpus, words: Words) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """(id per word, place in the dictionary or -1, fingerprint, tail class); ids from HEAD on are tail classes."""
    h, cls = words.hashes(fold=True), tail_class(words)
    if not len(corpus.words):
        return HEAD + cls, np.full(len(h), -1), h, cls
    at = np.minimum(np.searchsorted(corpus.words, h), len(corpus.words) - 1)
    at = np.where(corpus.words[at] == h, at, -1)
    known = np.where(at >= 0, corpus.ids[at], -1)
    return np.where(known >= 0, known, HEAD + cls).astype(np.int32), at, h, cls


def with_ends(ids: np.ndarray, first: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The ids of consecutive texts with END after each, and the offsets of the texts."""
    return np.insert(ids, first[1:], END), first + np.arange(len(first))


def _softmax(logits: np.ndarray) -> np.ndarray:
    e = np.exp(logits - logits.max(1, keepdims=True))
    return e / e.sum(1, keepdims=True)


def _sigmoid(x: np.ndarray) -> np.ndarray:
    return np.float32(0.5) * np.tanh(np.float32(0.5) * x) + np.float32(0.5)


class GatedModel:
    """h' = (1 - z) h + z tanh(in_c + (r h) W_c) with gates z, r; inputs are rows of a table per id."""

    def __init__(self, seed: int = 7):
        draw = np.random.default_rng(seed)
        small = lambda *shape: (draw.standard_normal(shape) * 0.1).astype(np.float32)
        zero = lambda *shape: np.zeros(shape, dtype=np.float32)
        classes = HEAD // PER_CLASS + TAIL
        self.p = {
            "enter": small(HEAD + TAIL, 3 * HIDDEN), "gates": small(HIDDEN, 2 * HIDDEN), "cell": small(HIDDEN, HIDDEN),
            "cls": zero(HIDDEN, classes), "cls_b": zero(classes), "word": zero(HEAD // PER_CLASS, PER_CLASS, HIDDEN), "word_b": zero(HEAD // PER_CLASS, PER_CLASS),
        }

    def step(self, x: np.ndarray, h: np.ndarray):
        a = self.p["enter"][x]
        g = _sigmoid(a[:, : 2 * HIDDEN] + h @ self.p["gates"])
        z, r = g[:, :HIDDEN], g[:, HIDDEN:]
        c = np.tanh(a[:, 2 * HIDDEN :] + (r * h) @ self.p["cell"])
        return h + z * (c - h), z, r, c

    @staticmethod
    def _class_of(y: np.ndarray) -> np.ndarray:
        return np.where(y < HEAD, y // PER_CLASS, HEAD // PER_CLASS + y - HEAD)

    def log_prob(self, h: np.ndarray, y: np.ndarray) -> np.ndarray:
        cls = self._class_of(y)
        logits = h @ self.p["cls"] + self.p["cls_b"]
        out = logits[np.arange(len(y)), cls] - np.log(np.exp(logits).sum(1))
        order = np.argsort(cls, kind="stable")
        edge = np.searchsorted(cls[order], np.arange(HEAD // PER_CLASS + 1))
        for k in range(HEAD // PER_CLASS):
            row = order[edge[k] : edge[k + 1]]
            if len(row):
                logits = h[row] @ self.p["word"][k].T + self.p["word_b"][k]
                out[row] += logits[np.arange(len(row)), y[row] % PER_CLASS] - np.log(np.exp(logits).sum(1))
        return out

    def start(self, n: np.ndarray) -> None:
        """Biases from the counts of the output ids."""
        n = n + 0.5
        per_class = np.concatenate([n[:HEAD].reshape(-1, PER_CLASS).sum(1), n[HEAD:]])
        self.p["cls_b"][:] = np.log(per_class / per_class.sum())
        self.p["word_b"][:] = np.log(n[:HEAD].reshape(-1, PER_CLASS) / n[:HEAD].reshape(-1, PER_CLASS).sum(1, keepdims=True))

    def fit(self, ids: np.ndarray, at: np.ndarray, epochs: int = 2, rate: float = 4e-3, lanes: int = LANES) -> None:
        """Truncated backpropagation over `lanes` parallel stretches of the documents' stream, STEPS at a time.  The last
        stretch is filled up from the stream's beginning, so no token is left out."""
        before = np.concatenate([[END], ids[:-1]])
        fresh = np.zeros(len(ids), dtype=bool)
        fresh[at[:-1]] = True
        length = -(-len(ids) // lanes)
        lanes = -(-len(ids) // length)
        cutters = lambda v: np.ascontiguousarray(np.resize(v, lanes * length).reshape(lanes, length).T)
        x, y, f = cutters(before), cutters(ids), cutters(fresh)
        m1 = {k: np.zeros_like(v) for k, v in self.p.items()}
        m2 = {k: np.zeros_like(v) for k, v in self.p.items()}
        t = 0
        for _ in range(epochs):
            h = np.zeros((lanes, HIDDEN), dtype=np.float32)
            for s in range(0, length, STEPS):
                grads, h = self._window(x[s : s + STEPS], y[s : s + STEPS], f[s : s + STEPS], h)
                t += 1
                for k, g in grads.items():
                    g = np.clip(g, -1, 1)
                    m1[k] += 0.1 * (g - m1[k])
                    m2[k] += 0.01 * (g * g - m2[k])
                    self.p[k] -= (rate / (1 - 0.9**t)) * m1[k] / (np.sqrt(m2[k] / (1 - 0.99**t)) + 1e-6)

    def _window(self, x: np.ndarray, y: np.ndarray, fresh: np.ndarray, h: np.ndarray):
        enter, keep = self.p["enter"][x], (~fresh).astype(h.dtype)[:, :, None]
        old, new, c = (np.empty((*x.shape, HIDDEN), dtype=enter.dtype) for _ in range(3))
        gate = np.empty((*x.shape, 2 * HIDDEN), dtype=enter.dtype)
        for s in range(len(x)):
            old[s] = h * keep[s]
            gate[s] = _sigmoid(enter[s, :, : 2 * HIDDEN] + old[s] @ self.p["gates"])
            c[s] = np.tanh(enter[s, :, 2 * HIDDEN :] + (gate[s, :, HIDDEN:] * old[s]) @ self.p["cell"])
            new[s] = h = old[s] + gate[s, :, :HIDDEN] * (c[s] - old[s])
        z, r, states = gate[:, :, :HIDDEN], gate[:, :, HIDDEN:], new
        flat, target = states.reshape(-1, HIDDEN), y.reshape(-1)
        g = {k: np.zeros_like(v) for k, v in self.p.items()}
        cls, rows, scale = self._class_of(target), np.arange(len(target)), np.float32(1 / len(target))
        d = _softmax(flat @ self.p["cls"] + self.p["cls_b"])
        d[rows, cls] -= 1
        d *= scale
        g["cls"], g["cls_b"] = flat.T @ d, d.sum(0)
        into = d @ self.p["cls"].T
        for k in np.unique(cls[target < HEAD]):
            row = np.flatnonzero((cls == k) & (target < HEAD))
            d = _softmax(flat[row] @ self.p["word"][k].T + self.p["word_b"][k])
            d[np.arange(len(row)), target[row] % PER_CLASS] -= 1
            d *= scale
            g["word"][k], g["word_b"][k] = d.T @ flat[row], d.sum(0)
            into[row] += d @ self.p["word"][k]
        into = into.reshape(states.shape)
        back = np.zeros_like(h)
        # rows of d: the slopes at the two gates and the cell
        d = np.empty((*x.shape, 3 * HIDDEN), dtype=enter.dtype)
        to_z, to_c, to_r, rest = (c - old) * z * (1 - z), z * (1 - c * c), old * r * (1 - r), 1 - z
        gates, cell = self.p["gates"].T.copy(), self.p["cell"].T.copy()
        for s in range(len(x) - 1, -1, -1):
            dh = into[s] + back
            d[s, :, 2 * HIDDEN :] = dc = dh * to_c[s]
            drh = dc @ cell
            d[s, :, :HIDDEN] = dh * to_z[s]
            d[s, :, HIDDEN : 2 * HIDDEN] = drh * to_r[s]
            back = (dh * rest[s] + drh * r[s] + d[s, :, : 2 * HIDDEN] @ gates) * keep[s]
        d, came = d.reshape(-1, 3 * HIDDEN), x.reshape(-1)
        g["gates"] = old.reshape(-1, HIDDEN).T @ d[:, : 2 * HIDDEN]
        g["cell"] = (r * old).reshape(-1, HIDDEN).T @ d[:, 2 * HIDDEN :]
        order = np.argsort(came, kind="stable")
        unit, first = np.unique(came[order], return_index=True)
        g["enter"][unit] = np.add.reduceat(d[order], first, axis=0)
        return g, h

    def score(self, ids: np.ndarray, at: np.ndarray, hold: int = 1 << 15) -> np.ndarray:
        """ln P of the output ids of every text, its state carried from its first token to its last."""
        size = np.diff(at)
        order = np.argsort(-size, kind="stable")
        begin, size = at[:-1][order], size[order]
        total = np.zeros(len(order))
        h = np.zeros((len(order), HIDDEN), dtype=np.float32)
        x = np.full(len(order), END)
        held, rows = [], 0
        live = len(order)
        for t in range(int(size[0]) if len(size) else 0):
            while size[live - 1] <= t:
                live -= 1
            h, x = h[:live], x[:live]
            h = self.step(x, h)[0]
            y = ids[begin[:live] + t]
            held.append((h, y))
            rows += live
            x = y
            if rows >= hold or t + 1 == size[0]:
                lp = self.log_prob(np.concatenate([v[0] for v in held]), np.concatenate([v[1] for v in held]))
                who = np.concatenate([np.arange(len(v[1])) for v in held])
                total += np.bincount(who, weights=lp, minlength=len(total))
                held, rows = [], 0
        out = np.empty(len(order))
        out[order] = total
        return out


    def flat(self) -> np.ndarray:
        return np.concatenate([self.p[k].ravel() for k in sorted(self.p)])

    def put(self, values: np.ndarray) -> None:
        at = 0
        for k in sorted(self.p):
            self.p[k] = values[at : at + self.p[k].size].reshape(self.p[k].shape).astype(np.float32)
            at += self.p[k].size


def encoded(learn: DataFrame, corpus: Corpus, shards: int) -> DataFrame:
    """(shard, place, ids): the output ids of every text of `learn`, ordered by place inside a shard."""
    sent = learn.sparkSession.sparkContext.broadcast(corpus)

    def run(batch: pa.RecordBatch):
        row = 0
        for _, _, w in pieces(batch["text"]):
            ids, at = with_ends(output_ids(sent.value, w)[0], w.first)
            buffers = [None, pa.py_buffer((2 * at).astype(np.int32).tobytes()), pa.py_buffer(ids.astype(np.int16).tobytes())]
            made = pa.Array.from_buffers(pa.binary(), len(at) - 1, buffers)
            yield pa.RecordBatch.from_arrays([batch["place"].slice(row, len(made)), made], ["place", "ids"])
            row += len(made)

    rows = each_batch(learn.select(F.xxhash64("doc_id", "text").alias("place"), "text"), run, "place long, ids binary", "text", 16 << 20)
    dealt = rows.select(F.pmod("place", F.lit(shards)).alias("shard"), "place", "ids").repartition(shards, "shard")
    return cut(dealt.sortWithinPartitions("shard", "place", "ids"))


def fitted(shards: DataFrame, model: GatedModel, epochs: int, rate: float, lanes: int) -> GatedModel:
    """The average, by tokens, of the models that `model` becomes on each of the shards."""
    sent = shards.sparkSession.sparkContext.broadcast(model)

    def learn(batches):
        total, weight = 0, 0

        def close(held: list[bytes]) -> None:
            nonlocal total, weight
            at = np.cumsum([0] + [len(h) // 2 for h in held])
            own = GatedModel()
            own.put(sent.value.flat())
            own.fit(np.frombuffer(b"".join(held), np.int16).astype(np.int64), at, epochs, rate, lanes)
            share = -(-int(at[-1]) // 4096)
            # whole numbers add up to the same sum in any order
            total = total + share * np.rint(own.flat().astype(np.float64) * 2.0**30).astype(np.int64)
            weight += share

        last, held = None, []
        for batch in batches:
            for shard, ids in zip(batch["shard"].to_pylist(), batch["ids"].to_pylist(), strict=True):
                if held and shard != last:
                    close(held)
                    held = []
                last = shard
                held.append(ids)
        if held:
            close(held)
        if weight:
            parts = [v.tobytes() for v in np.array_split(total, BLOCKS)]
            yield pa.RecordBatch.from_arrays([pa.array(np.arange(BLOCKS)), pa.array([weight] * BLOCKS), pa.array(parts, pa.binary())], ["block", "weight", "total"])

    def add(batches):
        sums: dict[int, list] = {}
        for batch in batches:
            for block, weight, total in zip(batch["block"].to_pylist(), batch["weight"].to_pylist(), batch["total"].to_pylist(), strict=True):
                held = sums.setdefault(block, [0, 0])
                held[0] += weight
                held[1] = held[1] + np.frombuffer(total, np.int64)
        columns = [pa.array(list(sums), pa.int64()), pa.array([v[0] for v in sums.values()], pa.int64()), pa.array([v[1].tobytes() for v in sums.values()], pa.binary())]
        yield pa.RecordBatch.from_arrays(columns, ["block", "weight", "total"])

    schema = "block long, weight long, total binary"
    got = shards.select("shard", "ids").mapInArrow(learn, schema).repartition("block").mapInArrow(add, schema).toArrow().sort_by("block")
    made = GatedModel()
    made.put(model.flat())
    if got.num_rows:
        sums = np.concatenate([np.frombuffer(t, np.int64) for t in got["total"].to_pylist()])
        made.put(sums / 2.0**30 / got["weight"][0].as_py())
    return made


def train(learn: DataFrame, corpus: Corpus) -> GatedModel:
    """The weights, fitted on every row of `learn`."""
    model = GatedModel()
    if not corpus.ends:
        return model
    n = np.zeros(HEAD + TAIL)
    head = corpus.ids >= 0
    n[corpus.ids[head]] = corpus.counts[head]
    n[END], n[HEAD:] = corpus.ends, corpus.tail
    model.start(n)
    shards = max(1, corpus.tokens // SHARD)
    rows = encoded(learn, corpus, shards)
    model = fitted(rows.where("shard = 0"), model, 2, 4e-3, LANES)
    for turn in range(min(ROUNDS, shards - 1)):
        model = fitted(rows.where((F.col("shard") > 0) & (F.pmod(F.col("shard"), F.lit(ROUNDS)) == turn)), model, 1, 4e-3 / (turn + 1), 2 * LANES)
    return model


def score_documents(docs: DataFrame, learnable: Column) -> DataFrame:
    rows = docs.select("doc_id", (~learnable).alias("held_out"), "text")
    learn = rows.where("NOT held_out").select("doc_id", "text")
    counts = cut(word_counts(learn))
    corpus = corpus_of(counts, learn.count())
    sent = docs.sparkSession.sparkContext.broadcast((corpus, train(learn, corpus)))

    def run(batch: pa.RecordBatch) -> pa.RecordBatch:
        corpus, model = sent.value
        n_tokens, n_known, base, model_log, rare, rare_cls, ids, at = [], [], [], [], [], [], [], [0]
        for _, _, w in pieces(batch["text"]):
            out, place, h, cls = output_ids(corpus, w)
            owner, n = w.owner, len(w.first) - 1
            seen = place >= 0
            count = corpus.counts[place[seen]] if len(corpus.counts) else np.zeros(0)
            n_tokens.append(np.diff(w.first) + 1)
            n_known.append(np.bincount(owner[seen], minlength=n) + (corpus.ends > 0))
            base.append(np.bincount(owner[seen], weights=np.log10(count + 1.0), minlength=n) + np.log10(corpus.ends + 1.0))
            tail = out[seen] >= HEAD
            of_class = np.bincount(owner[seen][tail], weights=corpus.log_known[cls[seen][tail]] + np.log(count[tail]), minlength=n)
            model_log.append(of_class)
            rare.append(h[~seen])
            rare_cls.append(cls[~seen])
            at.append(np.bincount(owner[~seen], minlength=n))
            ids.append(with_ends(out, w.first))
        shift = np.cumsum([0] + [len(i[0]) for i in ids[:-1]])
        where = np.concatenate([i[1][:-1] + s for i, s in zip(ids, shift, strict=True)] + [[sum(len(i[0]) for i in ids)]])
        total = np.concatenate(model_log) + model.score(np.concatenate([i[0] for i in ids]), where)
        offsets = np.cumsum(np.concatenate([np.atleast_1d(a) for a in at]))
        columns = [batch["doc_id"], batch["held_out"], pa.array(np.concatenate(n_tokens)), pa.array(np.concatenate(n_known)), pa.array(np.concatenate(base)), pa.array(total)]
        columns += [lists(np.concatenate(rare).view(np.int64), offsets, pa.int64()), lists(np.concatenate(rare_cls), offsets, pa.int32())]
        return pa.RecordBatch.from_arrays(columns, ["doc_id", "held_out", "n_tokens", "n_known", "base", "model", "rare", "rare_cls"])

    schema = "doc_id long, held_out boolean, n_tokens long, n_known long, base double, model double, rare array<long>, rare_cls array<int>"
    scored = cut(each_batch(rows, run, schema, "text", 16 << 20).withColumn("row", F.monotonically_increasing_id()))
    words = scored.select("row", F.explode(F.arrays_zip("rare", "rare_cls")).alias("w")).select("row", F.col("w.rare").alias("word"), F.col("w.rare_cls").alias("cls"))
    met = words.join(counts.select("word", "n"), "word", "left")
    known, unseen = (F.array(*[F.lit(float(v)) for v in a]) for a in (corpus.log_known, corpus.log_unseen))
    log_word = F.when(F.col("n").isNull(), F.get(unseen, F.col("cls"))).otherwise(F.get(known, F.col("cls")) + F.log(F.col("n")))
    added = met.groupBy("row").agg(F.count("n").alias("more_known"), F.sum(F.log10(F.coalesce("n", F.lit(0)) + 1.0)).alias("more_base"), F.sum(log_word).alias("more_model"))
    norm = float(np.log10(corpus.tokens + corpus.distinct + 1))
    out = scored.drop("rare", "rare_cls").join(added, "row", "left")
    extra = lambda c: F.coalesce(c, F.lit(0))
    return out.select(
        "doc_id", "held_out", "n_tokens", (F.col("n_known") + extra("more_known")).alias("n_known"), F.lit(corpus.tokens).cast("long").alias("train_tokens"),
        (F.col("base") + extra("more_base") - F.col("n_tokens") * norm).alias("base_score"), ((F.col("model") + extra("more_model")) / float(np.log(10))).alias("score"),
    )


def op2_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(table(spark, sf_dir, "documents"), crc_mod(F.col("doc_id"), 7) != 2)
