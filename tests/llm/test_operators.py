"""Each operator against brute force, an exact round trip, its library or held-out rows."""

import re
import zlib

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from linsketch.llm import decontamination, language_id, lm_scoring, ngram_jaccard, pii, sentencepiece_codec, substring_dedup, token_counts, topk_search, toxicity
from linsketch.llm.textkernel import pieces
from linsketch.llm.token_counts import vocabulary_path

SF = "/root/testdata/sf0.001"


@pytest.fixture(scope="module")
def texts(spark):
    return {r.doc_id: r.text for r in spark.read.parquet(f"{SF}/documents.parquet").collect()}


def words(t):
    return re.findall(r"[^\x20\x09-\x0D]+", t)


def folded(t):
    return "".join(c.lower() if "A" <= c <= "Z" else c for c in t)


def test_word_split(texts):
    odd = ["", " ", "a", " a b\x0b\x0cc ", "é\x1cü", None, *texts.values()]
    for row, stop, w in pieces(pa.array(odd), 1000):
        for i in range(row, stop):
            got = [w.data[a:b].tobytes().decode() for a, b in zip(w.start, w.end, strict=True)][w.first[i - row] : w.first[i - row + 1]]
            assert got == words(odd[i] or "")


def test_jaccard_components(spark, monkeypatch):
    draw = np.random.default_rng(3)
    base = [" ".join(draw.choice([f"w{i}" for i in range(500)], 60)) for _ in range(12)]
    docs = []
    for b in base:
        for _ in range(12):
            w = b.split()
            for at in draw.choice(60, draw.integers(0, 3), replace=False):
                w[at] = f"x{draw.integers(0, 10**6)}"
            docs.append((len(docs), " ".join(w)))
    sets = {i: {tuple(w[k : k + 4]) for k in range(len(w) - 3)} for i, t in docs for w in [t.split()]}
    parent = {i: i for i in sets}

    def root(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for a in sets:
        for b in range(a):
            if 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                x, y = root(a), root(b)
                parent[max(x, y)] = min(x, y)
    for block, few in ((2048, 16), (5, 16), (5, 1)):  # the last goes round by round
        monkeypatch.setattr(ngram_jaccard, "BLOCK", block)
        monkeypatch.setattr(ngram_jaccard, "FEW", few)
        got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_jaccard.jaccard_components(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
        assert got == {i: (len(s), root(i)) for i, s in sets.items()}


def test_stage_drops_near_copies_of_five_word_shingles(spark):
    # five-word similarity 0.804 to 0.815, four-word below 0.85
    docs = []
    for n, changed in ((50, [25]), (100, [30, 70]), (200, [30, 70, 110, 150])):
        w = [f"n{n}w{i}" for i in range(n)]
        docs += [(len(docs), " ".join(w)), (len(docs) + 1, " ".join("other" + x if i in changed else x for i, x in enumerate(w)))]
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    assert sorted(r.doc_id for r in ngram_jaccard.keep_one_per_group(frame).collect()) == [0, 2, 4]


def test_language_model(spark, texts):
    got = {r.doc_id: r for r in lm_scoring.op2_lm_scoring(spark, SF).collect()}
    held = {i for i in texts if zlib.crc32(str(i).encode()) % 7 == 2}
    tokens = {i: [*words(folded(t)), None] for i, t in texts.items()}
    counts = {}
    for i in set(texts) - held:
        for w in tokens[i]:
            counts[w] = counts.get(w, 0) + 1
    total = sum(counts.values())
    for i, ts in tokens.items():
        base = sum(np.log10((counts.get(w, 0) + 1) / (total + len(counts) + 1)) for w in ts)
        assert (got[i].held_out, got[i].n_tokens, got[i].n_known, got[i].train_tokens) == (i in held, len(ts), sum(w in counts for w in ts), total)
        assert np.isclose(got[i].base_score, base)
    assert sum(got[i].score for i in held) > sum(got[i].base_score for i in held)


def test_model_gradient_and_windows():
    model, draw = lm_scoring.GatedModel(), np.random.default_rng(0)
    for v in model.p.values():
        v += (draw.standard_normal(v.shape) * 0.1).astype(np.float32)
    model.p = {k: v.astype(np.float64) for k, v in model.p.items()}
    x, y, fresh = draw.integers(0, 1050, (4, 3)), draw.integers(0, 1050, (4, 3)), np.zeros((4, 3), bool)
    h = np.zeros((3, lm_scoring.HIDDEN))

    def loss():
        s, total = h, 0.0
        for t in range(4):
            s = model.step(x[t], s)[0]
            total -= model.log_prob(s, y[t]).sum()
        return total / 12

    grads, _ = model._window(x, y, fresh, h)
    for name, at in (("gates", (1, 5)), ("cell", (2, 3)), ("enter", (int(x[0, 0]), 4)), ("cls", (3, 7)), ("cls_b", (2,))):
        old = model.p[name][at]
        model.p[name][at] = old + 1e-5
        up = loss()
        model.p[name][at] = old - 1e-5
        down = loss()
        model.p[name][at] = old
        assert np.isclose((up - down) / 2e-5, grads[name][at], rtol=1e-3, atol=1e-7), name
    ids, at = draw.integers(0, 1050, 40), np.array([0, 25, 26, 40])
    assert np.allclose(model.score(ids, at, hold=1), model.score(ids, at))


def test_language_model_learns_from_all_rows(spark, monkeypatch):
    # a style that only rows beyond the first thousands (by id hash) are written in
    ids = [r.id for r in spark.range(1500).orderBy(F.xxhash64("id")).collect()]
    draw = np.random.default_rng(5)
    docs = [(i, " ".join(draw.choice([f"w{k}" for k in range(40)], 20)) if n < 1250 else "ping pong " * 30) for n, i in enumerate(ids)]
    frame = spark.createDataFrame([*docs, (-1, "ping pong " * 30)], "doc_id long, text string")

    def scores(shard, parts):
        monkeypatch.setattr(lm_scoring, "SHARD", shard)
        return {r.doc_id: (r.score, r.base_score) for r in lm_scoring.score_documents(frame.repartition(parts), F.col("doc_id") >= 0).collect()}

    # the style's words are known from the counts alone; that one of them foretells the other isn't
    whole, several = scores(1 << 20, 2), scores(1 << 13, 2)
    assert whole[-1][0] > whole[-1][1] + 10 and several[-1][0] > several[-1][1]
    again = scores(1 << 13, 5)
    assert all(np.allclose(several[i], again[i], rtol=1e-6) for i in several)  # batches round apart


def test_backpropagation_reaches_every_token(monkeypatch):
    seen = []
    window = lm_scoring.GatedModel._window
    monkeypatch.setattr(lm_scoring.GatedModel, "_window", lambda self, x, y, f, h: (seen.append(y.ravel().copy()), window(self, x, y, f, h))[1])
    for n in (1, 95, 97, 1000):
        seen.clear()
        lm_scoring.GatedModel().fit(np.arange(n), np.array([0, n]), epochs=1)
        assert set(np.concatenate(seen).tolist()) == set(range(n))


def test_toxicity_tolerates_gaps():
    model = toxicity.KernelModel([b"\x02idiot"])
    for text, least in (("you idiot", 0.9), ("i d i o t", 0.9), ("i.d*i-o.t!", 0.9), ("idxiot", 0.3), ("kind words", 0.0)):
        letters, offsets, _ = toxicity.units(np.frombuffer(text.encode(), np.uint8), np.array([0, len(text)]))
        best = model.unit_kernel(letters, offsets).max()
        assert best >= least and (least or best < 0.2), (text, best)


def test_toxicity_held_out(spark):
    got = toxicity.op3_toxicity(spark, "/root/testdata/sf0.01").join(spark.read.parquet("/root/testdata/sf0.01/labels.parquet"), "doc_id").where("held_out").collect()
    assert np.mean([r.predicted == r.toxic for r in got]) > 0.9


def test_substring_dedup(spark, texts):
    docs = {**texts, 900: " ".join(texts[2].split() * 3), 901: "start " + " ".join(words(texts[3])[5:90]) + " end"}
    first = {}
    for i in sorted(docs):
        w = words(docs[i])
        for k in range(len(w) - 49):
            first.setdefault(tuple(w[k : k + 50]), i)
    got = {r.doc_id: r for r in substring_dedup.remove_repeats(spark.createDataFrame(list(docs.items()), "doc_id long, text string")).collect()}
    for i, t in docs.items():
        w = words(t)
        gone = {p for k in range(len(w) - 49) if first[tuple(w[k : k + 50])] < i for p in range(k, k + 50)}
        assert got[i].n_removed == len(gone) and got[i].kept == " ".join(x for p, x in enumerate(w) if p not in gone)


def test_edit_matching(spark):
    draw = np.random.default_rng(5)
    letters = list("abcdefgh ")
    item = "".join(draw.choice(letters, 120)).strip()

    def least(pattern, text):
        row = list(range(len(pattern) + 1))
        best = row[-1]
        for c in text:
            new = [0]
            for i, p in enumerate(pattern):
                new.append(min(row[i] + (p != c), row[i + 1] + 1, new[-1] + 1))
            row, best = new, min(best, new[-1])
        return best

    docs = []
    for n in range(0, 40, 2):
        body = list(item)
        for _ in range(n):
            at = draw.integers(0, len(body))
            body[at : at + 1] = [[], ["z"], ["q", body[at]]][draw.integers(0, 3)]
        docs.append((n, "".join(draw.choice(letters, 80)) + "".join(body) + "".join(draw.choice(letters, 80))))
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    got = {r.doc_id: r.edits for r in decontamination.find_items(frame, spark.createDataFrame([(1, item)], "item_id long, text string")).collect()}
    pattern = decontamination.normal_bytes(item)
    want = {i: e for i, t in docs if (e := least(pattern, decontamination.normal_bytes(t))) <= len(pattern) // 10}
    assert got == want and len(want) >= 5


def test_pseudonyms(spark):
    samples = ["4111111111111111", "4111-1111-1111-1112", "+1 (017) 555-7713", "192.168.0.1", "300.1.1.1", "2024-02-29", "2023-02-29", "123-45-6789", "a.b@c.org", "DE89370400440532013000", "0000000000000000"]
    frame = spark.createDataFrame([(i, f"<{s}> and {s}") for i, s in enumerate(samples)], "doc_id long, text string")
    got = [r.text for r in pii.pseudonymise(frame, "k").orderBy("doc_id").collect()]
    again = [r.text for r in pii.pseudonymise(frame.repartition(3), "k").orderBy("doc_id").collect()]
    assert got == again
    for s, t in zip(samples, got, strict=True):
        a, b = t[1:].split("> and ")
        assert a == b
        if s in ("300.1.1.1", "2023-02-29", "4111-1111-1111-1112"):
            assert a == s
        elif "@" not in s:
            assert a != s and len(re.sub(r"\d+", "", a)) == len(re.sub(r"\d+", "", s))
    card = [int(c) for c in got[0][1:17]]
    assert sum(d if i % 2 else sum(divmod(2 * d, 10)) for i, d in enumerate(card)) % 10 == 0
    iban = got[9][1:23]
    assert int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1
    small = spark.range(1000).select(F.lpad(F.col("id").cast("string"), 3, "0").alias("d"))
    made = [r[0] for r in small.select(pii.permuted_digits(F.col("d"), "k", "t")).collect()]
    assert len(set(made)) == 1000 and all(len(m) == 3 for m in made)


def test_pseudonyms_without_adjacent_digits(spark):
    frame = spark.createDataFrame([(0, "dns 8.8.8.8 and 1.1.1.1"), (1, "12 dns 8.8.8.8 and 1.1.1.1"), (2, "4-1-1-1-1-1-1-1-1-1-1-1-1-1-1-1")], "doc_id long, text string")
    got = [r.text for r in pii.pseudonymise(frame, "k").orderBy("doc_id").collect()]
    assert "8.8.8.8" not in got[0] and "1.1.1.1" not in got[0] and got[1] == "12 " + got[0]
    assert got[2] != "4-1-1-1-1-1-1-1-1-1-1-1-1-1-1-1"


def test_cards_beside_digit_groups(spark):
    card, iso = "4111 1111 1111 1111", "2024-02-29"
    samples = [f"{card}", f"{card} 123", f"{card} 12/27", "4111111111111111 12 words", f"1234 {card}", f"12 {card} 7", f"{card} {iso}", f"{card} 10.0.0.1", f"{card} 12ab@c.org", f"{card} {card}"]
    frame = spark.createDataFrame(list(enumerate(samples)), "doc_id long, text string")
    got = [(r.text, r.n) for r in pii.pseudonymise(frame, "k", count_col="n").orderBy("doc_id").collect()]
    new = got[0][0]
    assert new != card and len(new) == len(card)
    kept = [new, f"{new} 123", f"{new} 12/27", new.replace(" ", "") + " 12 words", f"1234 {new}", f"12 {new} 7"]
    assert got[:6] == [(k, 1) for k in kept]
    assert all(t.startswith(new + " ") and t != s.replace(card, new) and n == 2 for s, (t, n) in zip(samples[6:9], got[6:9], strict=True))
    assert got[9] == (f"{new} {new}", 2)


def test_token_counts(spark, texts):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(vocabulary_path("word_bpe_49k.json"))
    extra = {1000: "A<|endoftext|>b <|startoftext|> it's ÀÉ 12,5 x", 1001: "don't  STOP\n\n!!"}
    frame = spark.createDataFrame(list({**texts, **extra}.items()), "doc_id long, text string")
    for r in token_counts.count_tokens(frame, vocabulary_path("word_bpe_49k.json")).collect():
        text = {**texts, **extra}[r.doc_id]
        assert r.n_tokens == len(t.encode(text, add_special_tokens=False)) and r.n_bytes == len(text.encode())


def test_piece_codec(spark, texts):
    import sentencepiece

    model = sentencepiece.SentencePieceProcessor(model_file=vocabulary_path("piece_bpe_32k.model"))
    ours = sentencepiece_codec.codec(vocabulary_path("piece_bpe_32k.model"))
    odd = ["", " ", "  a  b\n", "漢字 ok \x00", "▁x", "aaaaaaaaaaaaaaaaaaaaaaaa", *list(texts.values())[:60]]
    ids, at = ours.encode_column(pa.array(odd))
    for i, t in enumerate(odd):
        assert ids[at[i] : at[i + 1]].tolist() == model.encode(t)
    frame = spark.createDataFrame(list(texts.items()), "doc_id long, text string")
    coded = sentencepiece_codec.encode(frame, vocabulary_path("piece_bpe_32k.model"))
    assert {r.doc_id: r.text for r in sentencepiece_codec.decode(coded, vocabulary_path("piece_bpe_32k.model")).collect()} == texts
    assert sentencepiece_codec.digest(frame, vocabulary_path("piece_bpe_32k.model")).where("NOT round_trip").count() == 0
    by_score = sentencepiece_codec.PieceCodec(vocabulary_path("piece_bpe_32k.model"), "score")
    text = "▁hello"

    def total(ids):
        return sum(model.get_score(i) for i in ids)

    best = {0: 0.0}
    for end in range(1, len(text) + 1):
        best[end] = max(best[s] + by_score.rank[text[s:end]] for s in range(end) if text[s:end] in by_score.rank)
    assert np.isclose(total(by_score.run_ids(b" hello")), best[len(text)])


def test_language_held_out(spark):
    sf = "/root/testdata/sf0.01"
    got = language_id.op8_language_id(spark, sf).join(spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "lang"), "doc_id").where("held_out").collect()
    assert np.mean([r.lang_pred == r.lang for r in got]) > 0.97


def test_search_with_small_blocks(spark):
    draw = np.random.default_rng(2)
    x = draw.integers(-200, 200, (300, 8))
    x[100:140] = x[100]
    frame = spark.createDataFrame([(i, v.tolist()) for i, v in enumerate(x)], "vec_id long, v array<long>")
    got = {(r.query_id, r.rank): (r.vec_id, r.score) for r in topk_search.voronoi_topk(frame, "vec_id", "v", F.col("vec_id") % 5 == 0, 5, 16, 7, 40).collect()}
    s = x @ x.T
    for q in range(0, 300, 5):
        order = sorted((-s[q, j], j) for j in range(300) if j != q)[:5]
        assert [got[q, r + 1] for r in range(5)] == [(j, -v) for v, j in order]


def test_long_lists_of_near_copies_cost_their_length():
    """Copies of one text, each with a word of its own, several times the size of a block: the sketches that are compared
    grow with the number of copies, and all of them become one component."""
    def compared(count):
        draw = np.random.default_rng(4)
        base = np.unique(draw.integers(0, 1 << 63, 200).astype(np.uint64))
        sets = [np.unique(np.concatenate([base[4:], draw.integers(0, 1 << 63, 4).astype(np.uint64)])) for _ in range(count)]
        bits = [ngram_jaccard.parity_sketch(s, len(s)) for s in sets]
        work, one = [0], np.zeros(count, np.int64)
        found = ngram_jaccard._list_links(np.arange(count), np.array([len(s) for s in sets]), one, np.arange(count), one, bits, 85, False, set(), work)
        assert len(found) == count - 1
        return work[0]

    small, large = compared(200), compared(1600)
    assert large <= 9 * small and large <= 4 * 1600


def test_derived_answers_lose_no_pair():
    draw = np.random.default_rng(6)
    for across in (False, True):
        bases = [np.unique(draw.integers(0, 1 << 63, 60).astype(np.uint64)) for _ in range(6)]
        sets = []
        for k in range(240):
            b = bases[k % 6]
            sets.append(np.unique(np.concatenate([b[draw.random(len(b)) > 0.06 * draw.random()], draw.integers(0, 1 << 63, draw.integers(0, 7)).astype(np.uint64)])))
        n, zero = np.array([len(s) for s in sets]), np.zeros(240, np.int64)
        block = np.arange(240) % 2 if across else zero
        got = ngram_jaccard._list_links(np.arange(240), n, zero, np.arange(240), block, [ngram_jaccard.parity_sketch(s, len(s)) for s in sets], 85, True, set())
        got = {(min(p), max(p)) for p in got}
        for a in range(240):
            for b in range(a):
                both = len(np.intersect1d(sets[a], sets[b]))
                if 100 * both >= 85 * (n[a] + n[b] - both) and (not across or block[a] != block[b]):
                    assert (b, a) in got


def test_jaccard_pairs(spark):
    draw = np.random.default_rng(9)
    docs = []
    for b in range(5):
        base = draw.choice([f"b{b}w{i}" for i in range(300)], 70)
        for _ in range(9):
            w = base.copy()
            w[draw.choice(70, draw.integers(0, 3), replace=False)] = f"x{draw.integers(0, 10**6)}"
            docs.append((len(docs), " ".join(w)))
    docs.append((len(docs), docs[0][1]))
    sets = {i: frozenset(tuple(w[k : k + 4]) for k in range(len(w) - 3)) for i, t in docs for w in [t.split()]}
    first = {}
    for i, s in sets.items():
        first.setdefault(s, i)
    want = {(a, b) for s, a in first.items() for r, b in first.items() if a < b and 100 * len(s & r) >= 85 * len(s | r)}
    for block in (2048, 4):
        ngram_jaccard.BLOCK, kept = block, ngram_jaccard.BLOCK
        try:
            links, member = ngram_jaccard.jaccard_pairs(spark.createDataFrame(docs, "doc_id long, text string"))
            assert {(r.a, r.b) for r in links.collect()} == want
            assert {r.doc_id: r.node for r in member.collect()} == {i: first[s] for i, s in sets.items()}
        finally:
            ngram_jaccard.BLOCK = kept


def test_voronoi_bounds_prune_clustered_vectors(spark):
    draw = np.random.default_rng(12)
    centre = draw.normal(0, 4000, (24, 8))
    v = (centre[np.arange(3000) % 24] + draw.normal(0, 20, (3000, 8))).astype(int)
    frame = spark.createDataFrame([(i, x.tolist(), i % 50 == 0) for i, x in enumerate(v)], "vec_id long, v array<long>, q boolean")
    plan, _ = topk_search.routed(frame, 5, None, 4, 1024)
    assert plan.replication < 0.3
    got = {}
    for r in topk_search.voronoi_topk(frame, "vec_id", "v", F.col("q"), 5, None, 4, 200).collect():
        got.setdefault(r.query_id, {})[r.rank] = (r.vec_id, r.score)
    for q in range(0, 3000, 50):
        s = v @ v[q]
        s[q] = -(1 << 60)
        best = np.lexsort((np.arange(3000), -s))[:5]
        assert [got[q][k + 1] for k in range(5)] == [(int(b), int(s[b])) for b in best]


def test_substring_dedup_without_tables(spark, texts):
    """The way beyond the size of a bit table: probes meet blocks in a shuffle."""
    docs = spark.createDataFrame([*texts.items(), (901, "start " + " ".join(words(texts[3])[5:90]) + " end")], "doc_id long, text string")
    plain = {(r.doc_id, r.n_removed, r.kept) for r in substring_dedup.remove_repeats(docs).collect()}
    assert plain == {(r.doc_id, r.n_removed, r.kept) for r in substring_dedup.remove_repeats(docs, most_bits=5).collect()}
    assert any(r[1] for r in plain)


def test_hot_join_deals_hot_keys(spark):
    from linsketch.llm.common import hot_join

    left = spark.range(5000).selectExpr("id", "if(id < 4000, 7, id) AS k")
    right = left.groupBy("k").agg(F.min("id").alias("least"), F.count("*").alias("n"))
    got = hot_join(left, right, ["k"], F.col("id"), most=100)
    assert got.columns == ["k", "id", "least"] and got.count() == 5000
    assert {(r.k, r.least) for r in got.distinct().collect()} == {(r.k, r.least) for r in right.collect()}
    assert "_salt" in hot_join(left, right, ["k"], F.col("id"), most=100)._jdf.queryExecution().toString()
    assert hot_join(left, right, ["k"], F.col("id"), most=100, listed=0).count() == 5000


def test_tables_give_way_to_joins(spark, monkeypatch):
    """Ids beyond the size of a bit table are joined: same results."""
    from linsketch.llm import common

    docs = spark.createDataFrame([(i, f"a b c d e f g h {i % 7} x y z" if i % 3 else f"w{i} q r s t u") for i in range(60)], "doc_id long, text string")
    run = lambda: (sorted(map(tuple, ngram_jaccard.jaccard_components(docs).collect())), sorted(r.doc_id for r in ngram_jaccard.keep_one_per_group(docs).collect()), sorted(map(tuple, substring_dedup.remove_repeats(docs, 5).collect())))
    with_tables = run()
    monkeypatch.setattr(common.BitFilter, "MOST_BITS", 4)
    assert run() == with_tables


def test_tokens_of_rare_words_meet_their_counts_in_the_join(spark, texts):
    path = vocabulary_path("word_bpe_49k.json")
    frame = spark.createDataFrame([*texts.items(), (5000, None), (5001, ""), (3, "again the same id")], "doc_id long, text string")
    whole = sorted(map(tuple, token_counts.count_tokens(frame, path).collect()))
    assert whole == sorted(map(tuple, token_counts.count_tokens(frame, path, dictionary=0).collect())) == sorted(map(tuple, token_counts.count_tokens(frame, path, dictionary=50).collect()))
    plan = token_counts.count_tokens(frame, path)._jdf.queryExecution().toString()
    assert "Join" in plan


def test_spectrum_kernel_by_brute_force():
    draw = np.random.default_rng(8)
    texts = ["", "a", "ab", "Abc abc", "é漢", *("".join(draw.choice(list("abcdeé XYZ"), draw.integers(1, 900))) for _ in range(12)), " ".join(f"word{i}" for i in range(40_000))]

    def sets(t):
        b = bytes(c + 32 if 65 <= c <= 90 else c for c in t.encode())
        return {b[i : i + n] for n in (1, 2, 3) for i in range(len(b) - n + 1)}

    from linsketch.llm.textkernel import text_buffers

    got = language_id.gram_sets(*text_buffers(pa.array(texts)))
    assert [len(g) for g in got] == [len(sets(t)) for t in texts] and all(len(set(g.tolist())) == len(g) for g in got)
    model = language_id.SpectrumModel.of(["x"], [got[i] for i in (3, 5, 8, 17)])
    want = [[len(sets(t) & sets(texts[j])) / np.sqrt(max(1, len(sets(t))) * len(sets(texts[j]))) for j in (3, 5, 8, 17)] for t in texts]
    assert np.allclose(model.kernel(got), want, atol=1e-5)


def test_subsequence_kernel_by_brute_force():
    from itertools import combinations

    units, marks = [b"idiot", b"idxiot", b"clown", b"kind", b"aabbaab", b"qidiotq"], [b"idiot", b"clown"]

    def features(u):
        u, out = b"\x02" + u, {}
        for at in combinations(range(len(u)), 3):
            span = at[2] - at[0] + 1
            if span <= toxicity.SPAN:
                key = bytes(u[i] for i in at)
                out[key] = out.get(key, 0.0) + toxicity.DECAY**span
        return out

    model = toxicity.KernelModel([b"\x02" + m for m in marks])
    letters = np.frombuffer(b"".join(b"\x02" + u for u in units), np.uint8)
    got = model.unit_kernel(letters, np.concatenate([[0], np.cumsum([len(u) + 1 for u in units])]))
    for i, u in enumerate(units):
        for j, m in enumerate(marks):
            f, g = features(u), features(m)
            # a unit's own norm leaves repeated subsequences aside, a landmark's does not
            spans = [toxicity.DECAY ** (2 * (at[2] - at[0] + 1)) for at in combinations(range(len(u) + 1), 3) if at[2] - at[0] < toxicity.SPAN]
            want = sum(v * g.get(k, 0.0) for k, v in f.items()) / np.sqrt(sum(v * v for v in g.values())) / np.sqrt(max(sum(spans), toxicity.DECAY**6))
            assert np.isclose(got[i, j], want)


def test_feistel_by_a_second_implementation(spark):
    import hashlib

    def draw(*parts, digits):
        return int(hashlib.sha256(":".join(map(str, parts)).encode()).hexdigest()[:digits], 16)

    def permuted(x, left, right, key, tag):
        a, b = divmod(x, right)
        for i in range(1, pii.ROUNDS + 1):
            a = (a + draw(key, tag, "a", i, b, digits=12)) % left
            b = (b + draw(key, tag, "b", i, a, digits=12)) % right
        return a * right + b

    def digits(d, key, tag):
        n, low = len(d), len(d) // 2
        a, b = int(d[: n - low]), int(d[n - low :])
        for i in range(1, pii.ROUNDS + 1):
            a = (a + draw(key, tag, n, "a", i, b, digits=15)) % 10 ** (n - low)
            b = (b + draw(key, tag, n, "b", i, a, digits=15)) % 10**low
        return str(a).zfill(n - low) + str(b).zfill(low)

    small = spark.range(271 * 270).select("id", pii.feistel(F.col("id"), 271, 270, "k", "date").alias("y")).collect()
    assert len({r.y for r in small}) == len(small) and all(r.y == permuted(r.id, 271, 270, "k", "date") for r in small[:2000])
    values = ["00", "123", "4111111111", "370400440532013000", "9" * 36]
    frame = spark.createDataFrame([(v,) for v in values], "d string")
    assert [r[0] for r in frame.select(pii.permuted_digits(F.col("d"), "k", "t")).collect()] == [digits(v, "k", "t") for v in values]


def test_decoding_leaves_out_ids_that_are_none(spark):
    path = vocabulary_path("piece_bpe_32k.model")
    ids = sentencepiece_codec.codec(path).run_ids(b" hello")
    rows = [(1, ids), (2, [None, *ids, 10**6, -1]), (3, None), (4, [])]
    got = {r.doc_id: r.text for r in sentencepiece_codec.decode(spark.createDataFrame(rows, "doc_id long, ids array<int>"), path).collect()}
    assert got == {1: "hello", 2: "hello", 3: None, 4: ""}


def test_near_copies_in_lists_of_several_blocks_put_forward_few_pairs(spark, monkeypatch):
    draw = np.random.default_rng(21)
    base, docs = [f"w{i}" for i in range(120)], []
    for i in range(480):
        w = base.copy()
        w[draw.integers(0, 120)] = f"x{i}"
        docs.append((i, " ".join(w)))
    seen, solve = [], ngram_jaccard.links_of

    def counted(placed, *rest):
        seen.append(placed.count())  # rows that meet in blocks or pairs of blocks
        return solve(placed, *rest)

    monkeypatch.setattr(ngram_jaccard, "links_of", counted)
    monkeypatch.setattr(ngram_jaccard, "BLOCK", 32)
    frame, index = spark.createDataFrame(docs, "doc_id long, text string"), []
    made = ngram_jaccard._Index
    monkeypatch.setattr(ngram_jaccard, "_Index", lambda *a: index.append(made(*a)) or index[0])
    got = ngram_jaccard.jaccard_components(frame).collect()
    assert {r.component_id for r in got} == {0}
    assert sum(seen) <= 2 * index[0].entries.count()


def test_failed_links_to_near_copies_name_their_components_once(spark, monkeypatch):
    """Texts just beyond the limit of every near copy, where sketches leave most of those links possible, beside texts that only
    some of the copies link with."""
    draw = np.random.default_rng(22)
    base, docs = [f"w{i}" for i in range(120)], []
    for i in range(160):
        w = base.copy()
        w[draw.integers(4, 60)] = f"x{i}"
        docs.append((i, " ".join(w)))
    for k in range(16):
        w, at = base.copy(), 64 + 7 * (k % 8)
        w[at : at + 3] = [f"y{k}a", f"y{k}b", f"y{k}c"]
        if k >= 12:
            w[at : at + 3] = base[at : at + 3]
            w[5:8] = [f"z{k}a", f"z{k}b", f"z{k}c"]
        docs.append((len(docs), " ".join(w)))
    sets = {i: {tuple(w[k : k + 4]) for k in range(len(w) - 3)} for i, t in docs for w in [t.split()]}
    least = dict.fromkeys(sets)
    for i in sets:
        if least[i] is None:
            least[i], todo = i, [i]
            while todo:
                a = todo.pop()
                for b in sets:
                    if least[b] is None and 100 * len(sets[a] & sets[b]) >= 85 * len(sets[a] | sets[b]):
                        least[b] = i
                        todo.append(b)
    assert len(set(least.values())) > 6
    made, solve = [], ngram_jaccard.links_of

    def counted(placed, sketches, percent, every=False, **more):
        out = solve(placed, sketches, percent, every, **more)
        if every:
            made.append(out.count())
        return out

    monkeypatch.setattr(ngram_jaccard, "links_of", counted)
    for block, tokens in ((2048, 1 << 18), (40, 700)):  # the last in several blocks and parts
        monkeypatch.setattr(ngram_jaccard, "BLOCK", block)
        monkeypatch.setattr(ngram_jaccard, "TOKENS", tokens, raising=False)
        got = {r.doc_id: r.component_id for r in ngram_jaccard.jaccard_components(spark.createDataFrame(docs, "doc_id long, text string")).collect()}
        assert got == least
    assert made and max(made) <= 120, made  # pairs of components; pairs of sets were 782


def _random_list(rng, count):
    sets = [rng.integers(1, 1 << 62, int(rng.integers(20, 90)), dtype=np.uint64)]
    while len(sets) < count:
        s = sets[int(rng.integers(0, len(sets)))].copy()
        s[rng.integers(0, len(s), max(1, len(s) // 12))] = rng.integers(1, 1 << 62, max(1, len(s) // 12), dtype=np.uint64)
        sets.append(np.unique(s[: max(10, len(s) - int(rng.integers(0, 4)))]))
    n = np.array([len(s) for s in sets])
    return sets, n, [ngram_jaccard.parity_sketch(s, len(s)) for s in sets]


def test_short_lists_lose_no_pair(monkeypatch):
    rng = np.random.default_rng(5)
    for count in (2, 3, 9, 30):
        for _ in range(8):
            sets, n, bits = _random_list(rng, count)
            node, zero = np.arange(count), np.zeros(count, np.int64)
            comp, block = rng.integers(0, max(2, count // 2), count), rng.integers(0, 2, count)
            links = {(a, b) for a in range(count) for b in range(a) if comp[a] != comp[b] and 100 * (c := len(np.intersect1d(sets[a], sets[b]))) >= 85 * (n[a] + n[b] - c)}
            for dealt in (zero, block):
                want = {frozenset(p) for p in links if dealt is zero or len(set(block)) == 1 or block[p[0]] != block[p[1]]}
                refused = {(min(p), max(p)) for p in list(want)[:1]}
                for few in (0, 32):
                    monkeypatch.setattr(ngram_jaccard, "FEW_SETS", few)
                    found = ngram_jaccard._list_links(node, n, zero, comp, dealt, bits, 85, True, refused)
                    assert want - {frozenset(p) for p in refused} <= {frozenset(p) for p in found} and not {(min(p), max(p)) for p in found} & refused
                    once = ngram_jaccard._list_links(node, n, zero, comp, dealt, bits, 85, True, refused, once=True)
                    names = [frozenset((int(comp[a]), int(comp[b]))) for a, b in once]
                    assert len(set(names)) == len(names) and {frozenset((int(comp[a]), int(comp[b]))) for a, b in found} == set(names)


def test_a_long_list_copies_no_answers(monkeypatch):
    """Sets without similar ones are all leaders; copying all answers for each of them made the work cubic."""
    rng = np.random.default_rng(6)
    sets = [np.unique(rng.integers(1, 1 << 62, 100, dtype=np.uint64)) for _ in range(60)]
    made, stack = [], np.vstack
    monkeypatch.setattr(ngram_jaccard.np, "vstack", lambda rows: made.append(len(rows)) or stack(rows))
    one = np.zeros(60, np.int64)
    assert not ngram_jaccard._list_links(np.arange(60), np.array([len(s) for s in sets]), one, np.arange(60), one, [ngram_jaccard.parity_sketch(s, len(s)) for s in sets], 85, False, set())
    assert not made


def test_few_links_take_few_jobs(spark, monkeypatch):
    from linsketch.llm import common

    words = [f"w{i}" for i in range(60)]
    docs = [(i, " ".join(words[:58] + [f"x{i}"])) for i in range(5)] + [(i, " ".join(f"{i}v{j}" for j in range(40))) for i in range(5, 9)] + [(9, None)]
    frame = spark.createDataFrame(docs, "doc_id long, text string")
    links = spark.createDataFrame([(i + 1, i) for i in range(20) if i != 10], "a long, b long")
    context, got, parts = spark.sparkContext, [], []
    for at_hand in (1 << 17, 0):  # 0: by rounds and joins
        for module in (ngram_jaccard, common):
            monkeypatch.setattr(module, "AT_HAND", at_hand, raising=False)
        context.setJobGroup(f"few-links-{at_hand}", "")
        parts.append(sorted(map(tuple, ngram_jaccard.components(links).collect())))
        jobs = len(context.statusTracker().getJobIdsForGroup(f"few-links-{at_hand}"))
        got.append(sorted(map(tuple, ngram_jaccard.jaccard_components(frame).collect())))
        assert at_hand == 0 or jobs <= 3
    context.setLocalProperty("spark.jobGroup.id", None)
    assert parts[0] == parts[1] == [(i, 0 if i <= 10 else 11) for i in range(1, 21) if i != 11]
    assert got[0] == got[1] and [r[2] for r in got[0]] == [0] * 5 + [5, 6, 7, 8, 9]
