"""N-gram Jaccard join by set-relation skipping.

Documents are sets of word-shingle fingerprints.  Equal sets are one set from the start.  A set is entered under the
first tokens of its ordered list, as many as a similar set must meet (prefix filter); the order of tokens is global and
puts those that many documents share last, which keeps lists short.  Set relations then skip work on two levels:

* Index level.  The entries of a list are ordered by (set size, position of the token) and cut into blocks.  A block knows
  its sizes, its best position and its components.  Tokens before the shared one can't be shared, so positions bound the
  overlap: a whole list, or a pair of blocks, is skipped when sizes or positions rule out all of its pairs, or when
  all of its sets are in one component.  Of lists with the same sets only the first is worked on.
* Answer level.  Inside a block, parity sketches (a bit per token slot, flipped by every token) bound symmetric
  differences from below, and they are a metric.  A set without a similar leader becomes a leader and is compared with
  all sets in reach.  A set close to a leader derives its answers from the leader's: only sets whose computed
  difference to the leader lies within the set's own distance of the limit are looked at, all others can't be links.  In lists of
  more than FEW blocks the representatives of the blocks' components are joined first, so that the copies in a long list become one
  component in work that grows with the list, before any pair of blocks is opened.

Links put forward are verified on the whole sets.  For components only the strongest link of a set to each foreign component
is put forward; where one fails, the lists concerned name each pair of components that may still have a link, once, and the whole
sets of the smaller component are compared with those of the larger one inside tasks.  So no link between different components is
lost, and no row is made for a pair of sets.  `jaccard_pairs` verifies every candidate instead and returns all links between
different sets.

Two sets link when 100 * |a & b| >= percent * |a | b|.  Defined results: null, empty and wordless texts have the empty
set and their own id as component; rows of one doc_id are one node; a row without an id has a null component; other columns,
whatever their names, are left behind.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .common import AT_HAND, BitFilter, cut, each_batch, heaps_given_back, heaviest, hot_join, lists, maybe_of, table, without_ids
from .textkernel import mix64, pieces, shingles

SIZE, PERCENT = 4, 85
HOT_TOKENS = 1 << 16
BLOCK = 2048
FEW = 1
FEW_SETS = 32  # of a list without leaders
TOKENS = 1 << 18  # of the sets of one side that meet in a task


def prefix_length(n: np.ndarray, percent: int) -> np.ndarray:
    """Tokens of a set of size n that a similar set must meet one of."""
    return n - -(-percent * n // 100) + 1


def most_apart(a, b, percent: int):
    """The largest symmetric difference of linked sets of sizes a and b."""
    return (a + b) * (100 - percent) // (100 + percent)


def parity_sketch(tokens: np.ndarray, n: int) -> bytes:
    """Bits of the tokens modulo a power of two of at least 2 n slots, each token flipping its slot."""
    slots = sketch_slots(n)
    hit = np.bincount((mix64(tokens) & np.uint64(slots - 1)).astype(np.int64), minlength=slots) & 1
    return np.packbits(hit.astype(np.uint8)).tobytes()


def sketch_slots(n: int) -> int:
    return 1 << max(6, int(2 * max(1, n) - 1).bit_length())


def _fold_to(sketch: np.ndarray, size: int) -> np.ndarray:
    """A sketch with fewer slots: slots that agree modulo the smaller number are added up (parity)."""
    while sketch.shape[-1] > size:
        half = sketch.shape[-1] // 2
        sketch = sketch[..., :half] ^ sketch[..., half:]
    return sketch


def _apart(flat: np.ndarray, one: np.ndarray) -> np.ndarray:
    """The slots in which each of some sketches, as words, differs from one."""
    return np.bitwise_count(flat ^ one).sum(1, dtype=np.int32)


def _sets(batch: pa.RecordBatch, size: int) -> Iterator[tuple[int, np.ndarray]]:
    for row, stop, words in pieces(batch["text"]):
        values, at = shingles(words, size)
        for i in range(stop - row):
            yield row + i, values[at[i] : at[i + 1]]


def document_sets(docs: DataFrame, size: int, percent: int, hot_tokens: int = HOT_TOKENS) -> DataFrame:
    """(doc_id, n, s1, s2, prefix, sketch) of every row; s1 and s2 fingerprint the whole set."""
    rows = docs.select("doc_id", "text")

    def local_heavy(batch: pa.RecordBatch) -> pa.RecordBatch:
        firsts = [s[np.argsort(mix64(s))[: int(prefix_length(len(s), percent))]] for _, s in _sets(batch, size) if len(s)]
        token, count = np.unique(np.concatenate(firsts) if firsts else np.zeros(0, np.uint64), return_counts=True)
        many = count >= 4
        return pa.RecordBatch.from_arrays([pa.array(token[many].view(np.int64)), pa.array(count[many])], ["token", "n"])

    heavy = cut(each_batch(rows, local_heavy, "token long, n long", "text").groupBy("token").agg(F.sum("n").alias("n")))
    top = np.sort(heaviest(heavy, hot_tokens).toArrow()["token"].to_numpy().view(np.uint64))
    hot = rows.sparkSession.sparkContext.broadcast(top)

    def describe(batch: pa.RecordBatch) -> pa.RecordBatch:
        ids, n, s1, s2, first, at, sketches = batch["doc_id"], [], [], [], [], [0], []
        for _, s in _sets(batch, size):
            n.append(len(s))
            s1.append(int(mix64(s + np.uint64(1)).sum(dtype=np.uint64)))
            s2.append(int(mix64(s ^ np.uint64(0x5851F42D4C957F2D)).sum(dtype=np.uint64)))
            if len(s):
                late = np.zeros(len(s), dtype=bool)
                if len(hot.value):
                    where = np.minimum(np.searchsorted(hot.value, s), len(hot.value) - 1)
                    late = hot.value[where] == s
                order = np.lexsort((mix64(s), late))[: int(prefix_length(len(s), percent))]
                first.append(s[order])
            at.append(at[-1] + (len(first[-1]) if len(s) else 0))
            sketches.append(parity_sketch(s, len(s)) if len(s) else b"")
        flat = np.concatenate(first) if first else np.zeros(0, np.uint64)
        both = [pa.array(np.array(v, dtype=np.uint64).view(np.int64)) for v in (s1, s2)]
        return pa.RecordBatch.from_arrays([ids, pa.array(n, pa.int64()), *both, lists(flat.view(np.int64), np.array(at), pa.int64()), pa.array(sketches, pa.binary())], ["doc_id", "n", "s1", "s2", "prefix", "sketch"])

    return each_batch(rows, describe, "doc_id long, n long, s1 long, s2 long, prefix array<long>, sketch binary", "text")


def _list_links(
    node: np.ndarray, n: np.ndarray, place: np.ndarray, comp: np.ndarray, block: np.ndarray, sketch: list[bytes], percent: int, every: bool, refused: set,
    work: list[int] | None = None, once: bool = False,
) -> list[tuple[int, int]]:
    """Pairs of one block (or of two: then only pairs between them) to verify, sets in order of size.

    every=False: for each set the strongest possible link to each component that it isn't in yet;
    every=True: all possible links between different components; `once` too: one of each two components.
    `work[0]` counts the sketches compared."""
    out: list[tuple[int, int]] = []
    if len(node) < 2 or (comp == comp[0]).all():
        return out
    order = np.lexsort((node, n))
    node, n, place, comp, block = node[order], n[order], place[order], comp[order], block[order]
    if len(node) <= FEW_SETS:
        return _few_links(*(v.tolist() for v in (node, n, place, comp, block)), [sketch[i] for i in order], percent, every, refused, work, once)
    across = (block != block[0]).any()
    bits = [np.frombuffer(sketch[i], np.uint8) for i in order]
    width = len(bits[0])
    flat = np.zeros((len(node), width // 8), dtype=np.uint64)  # sizes grow along the list: fold larger sketches down
    group = np.unique(comp, return_inverse=True)[1]
    seen = np.zeros((int(group.max()) + 1,) * 2, dtype=bool) if once else None
    barred: dict[int, set[int]] = {}
    for a, b in refused:
        barred.setdefault(a, set()).add(b)
        barred.setdefault(b, set()).add(a)
    low = 0
    # a leader's difference to each set so far; rows are made in place and touched only once there is a leader for them
    leaders, answers, head, tail = np.empty(len(node), np.int64), np.empty((len(node), len(node)), np.int32), 0, 0
    for i in range(len(node)):
        flat[i] = _fold_to(bits[i], width).view(np.uint64)
        while 100 * n[low] < percent * n[i]:
            low += 1
        if len(bits[low]) > width:  # every set still in reach has a larger sketch now
            width = len(bits[low])
            flat = np.zeros((len(node), width // 8), dtype=np.uint64)
            for j in range(low, i + 1):
                flat[j] = _fold_to(bits[j], width).view(np.uint64)
            head = tail = 0
        head += int(np.searchsorted(leaders[head:tail], low))
        limit = int(most_apart(n[i], n[i], percent))  # sets in reach are no larger
        other = low + np.flatnonzero(group[low:i] != group[i])
        if across:
            other = other[block[other] != block[i]]
        near, apart = -1, np.zeros(0, np.int64)
        if head < tail:
            apart = _apart(flat[leaders[head:tail]], flat[i])
            answers[head:tail, i] = apart
            near = int(apart.argmin())
            near = near if apart[near] <= limit else -1
        if near < 0:
            made = _apart(flat[low : i + 1], flat[i])
            leaders[tail], answers[tail, low : i + 1] = i, made
            tail += 1
            gaps = made[other - low]
            if work is not None:
                work[0] += i - low
        else:
            # what the leader's answers leave open
            known, own = answers[head + near], int(apart[near])
            if work is not None:
                work[0] += tail - head
            other = other[np.abs(known[other] - own) <= limit]
            gaps = None
        if not len(other):
            continue
        # positions: tokens before the shared one can't be shared by both, so they bound the overlap
        room = np.minimum(n[other] - place[other], n[i] - place[i])
        fits = (100 + percent) * room >= percent * (n[other] + n[i])
        other = other[fits]
        if gaps is None:
            # the leader itself first: most followers need no more
            first = int(leaders[head + near])
            if not every and first in other and own <= most_apart(n[first], n[i], percent) and node[first] not in barred.get(node[i], ()):
                out.append((int(node[first]), int(node[i])))
                group[group == group[i]] = group[first]
                other = other[group[other] != group[i]]
            gaps = _apart(flat[other], flat[i])
            if work is not None:
                work[0] += len(other)
        else:
            gaps = gaps[fits]
        gap = gaps - most_apart(n[other], n[i], percent)
        ok = gap <= 0
        near = other[ok][np.argsort(gap[ok], kind="stable")]
        if node[i] in barred:
            near = near[[x not in barred[node[i]] for x in node[near].tolist()]]
        if once:
            near = near[~seen[group[i], group[near]]]
            near = near[np.unique(group[near], return_index=True)[1]]
            seen[group[i], group[near]] = seen[group[near], group[i]] = True
        if every:
            out += [(j, int(node[i])) for j in node[near].tolist()]
            continue
        for j in near.tolist():
            if group[j] == group[i]:
                continue
            out.append((int(node[j]), int(node[i])))
            group[group == group[i]] = group[j]
    return out


def _few_links(
    node: list[int], n: list[int], place: list[int], comp: list[int], block: list[int], sketch: list[bytes], percent: int, every: bool, refused: set,
    work: list[int] | None, once: bool,
) -> list[tuple[int, int]]:
    """_list_links for a few sets: each is compared with all smaller ones in reach, without leaders and arrays, whose making
    would cost more than the comparisons."""
    out: list[tuple[int, int]] = []
    named: set[tuple[int, int]] = set()
    bits, width, group = [int.from_bytes(s, "big") for s in sketch], [8 * len(s) for s in sketch], list(comp)
    across = any(b != block[0] for b in block)
    low = 0
    for i in range(len(node)):
        while 100 * n[low] < percent * n[i]:
            low += 1
        found = []
        for j in range(low, i):
            if group[j] == group[i] or across and block[j] == block[i] or (100 + percent) * min(n[j] - place[j], n[i] - place[i]) < percent * (n[j] + n[i]):
                continue
            own, wide = bits[i], width[i]
            while wide > width[j]:  # as _fold_to: the first slot is the highest bit
                wide //= 2
                own = own >> wide ^ own & (1 << wide) - 1
            gap = (own ^ bits[j]).bit_count() - most_apart(n[j], n[i], percent)
            if work is not None:
                work[0] += 1
            if gap <= 0:
                found.append((gap, j))
        for _, j in sorted(found):
            if group[j] == group[i] or (min(node[i], node[j]), max(node[i], node[j])) in refused:
                continue
            if once:
                two = (min(group[i], group[j]), max(group[i], group[j]))
                if two in named:
                    continue
                named.add(two)
            out.append((node[j], node[i]))
            if not every:
                old, new = group[i], group[j]
                group = [new if g == old else g for g in group]
    return out


def own_lists(entries: DataFrame, percent: int) -> DataFrame:
    """(token, size) of the lists worth a look: more than one component, a best position that the smallest sizes
    allow, and of lists with the same sets only the first in token order (it holds the first token that any two share)."""
    sign = [F.bit_xor(F.xxhash64("node", F.lit(salt))).alias(f"x{salt}") for salt in (1, 2)]
    bounds = [F.min("comp").alias("c1"), F.max("comp").alias("c2"), F.min("n").alias("n1"), F.max(F.col("n") - F.col("place")).alias("room")]
    per_list = entries.groupBy("token").agg(F.count("*").alias("size"), *bounds, *sign, F.min(F.struct("node", "place")).alias("head"))
    per_list = per_list.where((F.col("size") > 1) & (F.col("c1") < F.col("c2")) & ((100 + percent) * F.col("room") >= 2 * percent * F.col("n1")))
    first = per_list.groupBy("size", "x1", "x2", "head.node").agg(F.min(F.struct("head.place", "token")).alias("first"))
    return first.select("first.token", "size")


def in_blocks(entries: DataFrame, chosen: DataFrame, long: bool, apart: int = 1) -> DataFrame:
    """The entries of the chosen lists with the block that each is in: about BLOCK entries next to each other in order of
    (size, position).  Only counts per (token, size, position) are ordered; entries alike in all of them are dealt by a
    hash.  apart > 1 keeps components in so many classes of their own among such entries."""
    placed = entries.join(chosen, "token")
    if not long:
        return placed.withColumn("block", F.lit(0).cast("long")).drop("size")
    placed = placed.withColumn("class", F.pmod(F.xxhash64("comp"), F.lit(apart)))
    alike = ["token", "n", "place", "class"]
    cells = placed.where(F.col("size") > BLOCK).groupBy(*alike).agg(F.count("*").alias("c"))
    before = Window.partitionBy("token").orderBy("n", "place", "class").rowsBetween(Window.unboundedPreceding, -1)
    cells = cells.withColumn("begin", F.coalesce(F.sum("c").over(before), F.lit(0)))
    at = F.col("begin") + F.pmod(F.xxhash64("node", F.lit(7)), F.col("c"))
    return placed.join(cells, alike, "left").withColumn("block", F.coalesce(F.floor(at / BLOCK), F.lit(0))).drop("size", "class", "c", "begin")


def open_pairs(placed: DataFrame, percent: int) -> DataFrame:
    """(token, block, i, j): for every pair of blocks that sizes, positions and components can't rule out, its two blocks."""
    alike = [F.min("n").alias("n1"), F.max("n").alias("n2"), F.max(F.col("n") - F.col("place")).alias("room"), F.min("comp").alias("c1"), F.max("comp").alias("c2")]
    block = placed.groupBy("token", "block").agg(*alike)
    a, b = (block.select("token", *[F.col(c).alias(f"{side}_{c}") for c in ("block", "n1", "n2", "room", "c1", "c2")]) for side in "ab")
    pairs = a.join(b, "token").where("a_block <= b_block").where(
        f"100 * a_n2 >= {percent} * b_n1 AND 100 * b_n2 >= {percent} * a_n1 AND {100 + percent} * least(a_room, b_room) >= {percent} * (a_n1 + b_n1) "
        "AND NOT (a_c1 = a_c2 AND b_c1 = b_c2 AND a_c1 = b_c1)"
    )
    pairs = pairs.select("token", F.col("a_block").alias("i"), F.col("b_block").alias("j"))
    return pairs.withColumn("block", F.explode(F.array_distinct(F.array("i", "j"))))


def links_of(placed: DataFrame, sketches: DataFrame, percent: int, every: bool = False, once: bool = False) -> DataFrame:
    """Distinct (a, b) to verify, from rows (token, i, j, block, node, n, place, comp[, refused]) and (node, sketch); the rows
    of one (token, i, j) are a block or two and of bounded number.  `once`, besides `every`: (a, b) are the components
    between which a list leaves a link possible."""
    names = ["node", "n", "place", "comp", "block", "sketch"] + (["refused"] if every else [])

    def solve(parts: list[tuple]) -> set[tuple[int, int]]:
        """Of one list, whose rows came in so many parts: arrays and, from the sketch on, lists."""
        cols = parts[0] if len(parts) == 1 else [np.concatenate(c) if isinstance(c[0], np.ndarray) else sum(c, []) for c in zip(*parts, strict=True)]
        node, comp = cols[0], cols[3]
        refused = set()
        if every:
            for x, others in zip(node.tolist(), cols[6], strict=True):
                refused.update((min(x, o), max(x, o)) for o in others or ())
        found = _list_links(*cols[:6], percent, every, refused, once=once)
        if once and found:
            of = dict(zip(node.tolist(), comp.tolist(), strict=True))
            found = [(of[a], of[b]) for a, b in found]
        return {(min(p), max(p)) for p in found}

    def by_list(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Consecutive rows of one (token, i, j) are solved together; they may come in several batches."""
        held: list[tuple] = []

        def batch_of(pairs: set) -> pa.RecordBatch:
            return pa.RecordBatch.from_arrays([pa.array([p[k] for p in sorted(pairs)], pa.int64()) for k in (0, 1)], ["a", "b"])

        last = None
        for batch in batches:
            if not batch.num_rows:
                continue
            key = np.column_stack([batch[c].to_numpy() for c in ("token", "i", "j")])
            cuts = np.concatenate([[0], np.flatnonzero((key[1:] != key[:-1]).any(1)) + 1, [len(key)]])
            cols = [batch[c].to_numpy() for c in names[:5]] + [batch[c].to_pylist() for c in names[5:]]
            pairs: set[tuple[int, int]] = set()
            for a, b in zip(cuts[:-1].tolist(), cuts[1:].tolist(), strict=True):
                if held and (a or tuple(key[0]) != last):
                    pairs |= solve(held)
                    held = []
                held.append(tuple(c[a:b] for c in cols))
            last = tuple(key[-1])
            yield batch_of(pairs)
        if held:
            yield batch_of(solve(held))

    # in order of size a set that may have a link has one to a neighbour; dealt by blocks, so no list is one task's
    placed = placed.select("token", "i", "j", *[c for c in names if c != "sketch"]).repartition("token", "i", "j")
    by_size = Window.partitionBy("token", "i", "j").orderBy("n", "node")
    placed = placed.withColumn("under", F.lag("n").over(by_size)).withColumn("over", F.lead("n").over(by_size))
    room = (100 + percent) * (F.col("n") - F.col("place"))
    up = (100 * F.col("n") >= percent * F.col("over")) & (room >= percent * (F.col("n") + F.col("over")))
    placed = placed.where((100 * F.col("under") >= percent * F.col("n")) | up)
    placed = placed.join(sketches, "node").select("token", "i", "j", *names)
    return placed.repartition("token", "i", "j").sortWithinPartitions("token", "i", "j").mapInArrow(by_list, "a long, b long").distinct()


def verify(docs: DataFrame, pairs: DataFrame, size: int, percent: int) -> DataFrame:
    """(a, b, linked): the pairs decided on whole sets; AT_HAND of them are broadcast."""
    pairs = cut(pairs)
    if pairs.count() <= AT_HAND:
        rows = pairs.toArrow()
        sieve = BitFilter.on_driver(np.unique(np.concatenate([rows[c].to_numpy() for c in "ab"])))
        pairs = F.broadcast(docs.sparkSession.createDataFrame(rows, "a long, b long"))
        sets = _sets_of(docs, sieve, size)
    else:
        sets = whole_sets(docs, pairs.select(F.explode(F.array("a", "b")).alias("doc_id")).distinct(), size)

    def decide(batch: pa.RecordBatch) -> pa.RecordBatch:
        linked = []
        for x, y in zip(batch["x"], batch["y"], strict=True):
            x, y = (np.frombuffer(v.as_py(), np.uint64) for v in (x, y))
            both = len(np.intersect1d(x, y, assume_unique=True))
            linked.append(100 * both >= percent * (len(x) + len(y) - both))
        return pa.RecordBatch.from_arrays([batch["a"], batch["b"], pa.array(linked, pa.bool_())], ["a", "b", "linked"])

    left = pairs.join(sets.select(F.col("doc_id").alias("a"), F.col("tokens").alias("x")), "a")
    both = left.join(sets.select(F.col("doc_id").alias("b"), F.col("tokens").alias("y")), "b").select("a", "b", "x", "y")
    return each_batch(both, decide, "a long, b long, linked boolean").groupBy("a", "b").agg(F.max("linked").alias("linked"))


def whole_sets(docs: DataFrame, named: DataFrame, size: int) -> DataFrame:
    """(doc_id, tokens) of the named documents, and of few others; the text of the rest isn't moved (where the named ids are too
    many for a bit table, they are joined instead)."""
    made = BitFilter.sized(named)
    return _sets_of(docs if made is not None else docs.join(named, "doc_id", "left_semi"), made, size)


def _sets_of(docs: DataFrame, made: BitFilter | None, size: int) -> DataFrame:
    """(doc_id, tokens) of the documents that the bit table doesn't rule out."""
    sieve = docs.sparkSession.sparkContext.broadcast(made)

    def whole(batch: pa.RecordBatch):
        if sieve.value is not None:
            batch = batch.filter(pa.array(maybe_of(batch, sieve.value)))
        got = list(_sets(batch, size))
        yield pa.RecordBatch.from_arrays([batch["doc_id"], pa.array([s.tobytes() for _, s in got], pa.binary())], ["doc_id", "tokens"])

    return each_batch(docs.where("doc_id IS NOT NULL").select("doc_id", "text"), whole, "doc_id long, tokens binary", "text")


def _first_links(host: list[np.ndarray], guest: list[np.ndarray], percent: int) -> Iterator[tuple[int, int]]:
    """(guest, host) by number: of every guest that has a link, the first."""
    if not host or not guest:
        return
    n = np.array([len(h) for h in host])
    flat, owner = np.concatenate(host), np.repeat(np.arange(len(host)), n)
    order = np.argsort(flat, kind="stable")
    flat, owner = flat[order], owner[order]
    for g, tokens in enumerate(guest):
        begin, end = np.searchsorted(flat, tokens, "left"), np.searchsorted(flat, tokens, "right")
        many = end - begin
        at = np.repeat(begin - (np.cumsum(many) - many), many) + np.arange(many.sum())
        both = np.bincount(owner[at], minlength=len(host))
        linked = np.flatnonzero(100 * both >= percent * (n + len(tokens) - both))
        if len(linked):
            yield g, int(linked[0])


def links_between(docs: DataFrame, contested: DataFrame, sets: DataFrame, size: int, percent: int) -> DataFrame:
    """(a, b): links between the contested pairs (a, b) of components, decided on the whole sets of `sets` (node, n, comp); for
    every set of the smaller component one at most in each part of the larger one.  The sets of a component are sent once for
    all components that it meets, in parts of about TOKENS tokens."""
    weight = sets.groupBy("comp").agg(F.count("*").alias("w"), F.sum("n").alias("t"))
    of = [weight.select(F.col("comp").alias(c), F.struct("w", "t").alias(f"of_{c}")) for c in "ab"]
    larger = F.col("of_a.w") >= F.col("of_b.w")
    pairs = contested.join(of[0], "a").join(of[1], "b")
    pairs = pairs.select(*[F.when(larger, F.col(x)).otherwise(F.col(y)).alias(to) for x, y, to in (("a", "b", "host"), ("b", "a", "comp"), ("of_a.t", "of_b.t", "t"), ("of_b.t", "of_a.t", "u"))])
    pairs = cut(pairs)
    parts = pairs.groupBy("host").agg(*[F.ceil(t / TOKENS).cast("int").alias(c) for t, c in ((F.max("t"), "hosts"), (F.sum("u"), "guests"))])
    hosts = sets.withColumnRenamed("comp", "host").join(parts, "host").select("host", "node", F.lit(False).alias("guest"), *_dealt("hosts", "i", "guests", "j"))
    guests = pairs.select("host", "comp").join(sets, "comp").join(parts, "host").select("host", "node", F.lit(True).alias("guest"), *_dealt("guests", "j", "hosts", "i"))
    met = cut(hosts.withColumn("j", F.explode("j")).select("host", "i", "j", "node", "guest").unionByName(guests.withColumn("i", F.explode("i"))))
    met = met.join(whole_sets(docs, met.select(F.col("node").alias("doc_id")).distinct(), size).withColumnRenamed("doc_id", "node"), "node")

    def solve(rows: list[tuple[int, bool, np.ndarray]]) -> Iterator[tuple[int, int]]:
        host, guest = ([r for r in rows if r[1] == side] for side in (False, True))
        for g, h in _first_links([r[2] for r in host], [r[2] for r in guest], percent):
            yield guest[g][0], host[h][0]

    def by_host(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        """Consecutive rows of one (host, i, j) are decided together; they may come in several batches."""
        held: list[tuple[int, bool, np.ndarray]] = []
        last = None
        for batch in batches:
            found: list[tuple[int, int]] = []
            for *key, node, side, tokens in zip(*(batch[c].to_pylist() for c in ("host", "i", "j", "node", "guest", "tokens")), strict=True):
                if key != last:
                    found += solve(held)
                    held, last = [], key
                held.append((node, side, np.frombuffer(tokens, np.uint64)))
            yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in found], pa.int64()) for k in (0, 1)], ["a", "b"])
        found = list(solve(held))
        yield pa.RecordBatch.from_arrays([pa.array([p[k] for p in found], pa.int64()) for k in (0, 1)], ["a", "b"])

    met = met.select("host", "i", "j", "node", "guest", "tokens").repartition("host", "i", "j").sortWithinPartitions("host", "i", "j")
    return met.mapInArrow(by_host, "a long, b long").distinct()


def _dealt(own: str, part: str, others: str, each: str) -> list:
    """The part of its own side that a set is in, and all parts of the other side."""
    return [F.pmod(F.xxhash64("node", F.lit(11)), F.col(own)).cast("int").alias(part), F.sequence(F.lit(0), F.col(others) - 1).alias(each)]


def _contracted(pairs: Iterator[tuple[int, int]]) -> pa.RecordBatch:
    """(a, b): the nodes of the pairs but the smallest of each component, each with that one."""
    parent: dict[int, int] = {}

    def root(x: int) -> int:
        while parent.setdefault(x, x) != x:
            parent[x] = parent[parent[x]]
            x = parent[x]
        return x

    for a, b in pairs:
        x, y = root(a), root(b)
        if x != y:
            parent[max(x, y)] = min(x, y)
    stars = [(x, root(x)) for x in parent if root(x) != x]
    return pa.RecordBatch.from_arrays([pa.array([p[k] for p in stars], pa.int64()) for k in (0, 1)], ["a", "b"])


def components(links: DataFrame) -> DataFrame:
    """(node, component) of the linked nodes: AT_HAND links are put together on the driver, and the result is to be broadcast;
    more of them by rounds of local contraction and smallest-neighbour stars.  `links` is stored or cheap to make again."""
    links = links.select("a", "b")
    if links.count() <= AT_HAND:
        made = _contracted(zip(*(c.to_pylist() for c in links.toArrow().columns), strict=True))
        rows = pa.table([made["a"], made["b"]], ["node", "component"])
        return F.broadcast(links.sparkSession.createDataFrame(rows, "node long, component long"))

    def contract(batches):
        yield _contracted(p for batch in batches for p in zip(batch["a"].to_pylist(), batch["b"].to_pylist(), strict=True))

    # stars: a is a node, b a smaller one of its component; one exchange by a serves the minimum, the join and the distinct
    stars = cut(links.mapInArrow(contract, "a long, b long").distinct())
    while True:
        by_a = stars.repartition("a")
        # every centre and leaf meets the smallest node it touches
        least = by_a.groupBy("a").agg(F.min("b").alias("m"))
        hung = by_a.join(least, "a")
        moved = hung.where("b <> m").select(F.col("b").alias("a"), F.col("m").alias("b")).unionByName(least.select("a", F.col("m").alias("b"))).repartition("a").distinct()
        upper = moved.join(moved.groupBy(F.col("a").alias("b")).agg(F.min("b").alias("up")), "b", "left")
        upper = upper.select("a", F.coalesce("up", "b").alias("b"), (F.col("up").isNotNull()).cast("int").alias("open")).repartition("a")
        of_a = Window.partitionBy("a")
        several = (F.min("b").over(of_a) < F.max("b").over(of_a)).cast("int")
        stars = cut(upper.groupBy("a", "b").agg(F.max("open").alias("open")).withColumn("several", several))
        state = stars.agg(F.max("several"), F.max("open")).first()
        stars = stars.select("a", "b")
        if not state[0] and not state[1]:
            return stars.select(F.col("a").alias("node"), F.col("b").alias("component"))


class _Index:
    """Sets, classes of equal sets and prefix entries of `docs`."""

    def __init__(self, docs: DataFrame, size: int, percent: int):
        self.docs, self.size, self.percent = docs, size, percent
        self.base = cut(document_sets(docs, size, percent))
        used = self.base.where("n > 0 AND doc_id IS NOT NULL")
        sets = used.select("doc_id", "n", "s1", "s2")
        alike = ["size", "s1", "s2"]  # one group of copies may hold a third of all documents
        sets = sets.withColumnRenamed("n", "size")
        self.member = cut(hot_join(sets, sets.groupBy(*alike).agg(F.min("doc_id").alias("node"), F.count("*").alias("n")), alike, F.xxhash64("doc_id"), stored=False).select("doc_id", "node").distinct())
        # rows of one doc_id with different texts are one node: their sets' nodes are linked from the start
        self.same = self.member.groupBy("doc_id").agg(F.min("node").alias("b"), F.max("node").alias("a")).where("a <> b").select("a", "b")
        copies = cut(self.member.groupBy("doc_id").agg(F.max((F.col("node") == F.col("doc_id")).cast("int")).alias("own")).where("own = 0").select("doc_id"))
        first = cut(without_ids(used.select("doc_id", "n", "prefix", "sketch"), copies).withColumnRenamed("doc_id", "node"))
        shared = cut(first.select(F.explode("prefix").alias("token")).groupBy("token").agg(F.count("*").alias("c")).where("c > 1").select("token"))
        made = BitFilter.sized(shared)
        sieve = docs.sparkSession.sparkContext.broadcast(made)

        def entered(batch: pa.RecordBatch) -> pa.RecordBatch:
            """The entries under tokens that the bit table can't rule out as a set's own (those make lists of one)."""
            at, flat = batch["prefix"].offsets.to_numpy().astype(np.int64), batch["prefix"].values.to_numpy()
            flat = flat[at[0] : at[-1]]
            keep = np.flatnonzero(sieve.value.test(flat)) if sieve.value is not None else np.arange(len(flat))
            row = np.searchsorted(at - at[0], keep, "right") - 1
            take = pa.array(row)
            return pa.RecordBatch.from_arrays([batch["node"].take(take), batch["n"].take(take), pa.array((keep - (at - at[0])[row]).astype(np.int32)), pa.array(flat[keep])], ["node", "n", "place", "token"])

        entries = each_batch(first.select("node", "n", "prefix"), entered, "node long, n long, place int, token long")
        self.entries = cut(entries if made is not None else entries.join(shared, "token", "left_semi"))
        self.sketches = first.select("node", "sketch")

    def named(self, comp: DataFrame | None = None, tokens: DataFrame | None = None) -> DataFrame:
        """The entries (of some lists) with their components: their own node at first."""
        rows = self.entries if tokens is None else self.entries.join(tokens, "token", "left_semi")
        if comp is None:
            return rows.withColumn("comp", F.col("node"))
        return rows.join(comp, "node", "left").withColumn("comp", F.coalesce("component", "node")).drop("component")

    def checked(self, placed: DataFrame, every: bool = False) -> DataFrame:
        heaps_given_back(self.docs.sparkSession)  # several passes follow each other, each with shuffles of its own
        return cut(verify(self.docs, links_of(placed, self.sketches, self.percent, every), self.size, self.percent))

    def decided(self, entries: DataFrame, placed: DataFrame) -> DataFrame:
        """Links, decided on whole sets, between the components of `entries` between which `placed` leaves some possible."""
        heaps_given_back(self.docs.sparkSession)
        contested = cut(links_of(placed, self.sketches, self.percent, every=True, once=True))
        named = contested.select(F.explode(F.array("a", "b")).alias("comp")).distinct()
        sets = cut(entries.select("node", "n", "comp").distinct().join(named, "comp", "left_semi"))
        return cut(links_between(self.docs, contested, sets, self.size, self.percent))


def _between(placed: DataFrame, percent: int) -> DataFrame:
    return placed.join(open_pairs(placed, percent), ["token", "block"])


def _within(placed: DataFrame) -> DataFrame:
    return placed.withColumn("i", F.col("block")).withColumn("j", F.col("block"))


def _chosen(entries: DataFrame, percent: int) -> tuple[DataFrame, int]:
    """The lists worth a look, to be broadcast where they are few, and the size of the longest."""
    chosen = cut(own_lists(entries, percent))
    count, longest = chosen.agg(F.count("*"), F.coalesce(F.max("size"), F.lit(0))).first()
    return F.broadcast(chosen) if count <= AT_HAND else chosen, longest


def _placed(entries: DataFrame, chosen: DataFrame, longest: int, percent: int, apart: int = 64) -> DataFrame:
    """The entries with the pairs of blocks (i, j) that they are looked at in: short lists are one block."""
    if longest <= BLOCK:
        return _within(in_blocks(entries, chosen, False))
    return _between(cut(in_blocks(entries, chosen, True, apart)), percent)


def jaccard_components(docs: DataFrame, size: int = SIZE, percent: int = PERCENT) -> DataFrame:
    """(doc_id, n_shingles, component_id) of every row of `docs`."""
    index = _Index(docs, size, percent)
    entries = index.named()
    chosen, longest = _chosen(entries, percent)
    if longest <= FEW * BLOCK:  # an entry meets FEW blocks at most: all open pairs at once
        checked = index.checked(_placed(entries, chosen, longest, percent))
        links = checked.where("linked").select("a", "b").unionByName(index.same)
        failed = checked.where("NOT linked").select("a", "b")
    else:
        links, failed = _round_by_round(index, entries, chosen)
    comp = components(links)
    count = failed.count()
    if count:
        failed = F.broadcast(failed) if count <= AT_HAND else failed
        at_a = index.entries.select("token", F.col("node").alias("a"))
        at_b = index.entries.select("token", F.col("node").alias("b"))
        open_lists = failed.join(at_a, "a").join(at_b, ["token", "b"]).select("token").distinct()
        refused = failed.groupBy(F.col("a").alias("node")).agg(F.collect_set("b").alias("refused"))
        again = cut(index.named(comp, open_lists).join(refused, "node", "left"))
        more = index.decided(again, _placed(again, *_chosen(again, percent), percent))
        if not more.isEmpty():  # the components found so far are stars already
            comp = components(comp.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))
    named = index.member.join(comp, "node", "left").select("doc_id", F.coalesce("component", "node").alias("component"))
    least = named.groupBy("component").agg(F.min("doc_id").alias("component_id"), F.count("*").alias("n"))
    named = hot_join(named, least, ["component"], F.xxhash64("doc_id"), stored=False).groupBy("doc_id").agg(F.min("component_id").alias("component_id"))
    return index.base.select("doc_id", F.col("n").alias("n_shingles")).join(named, "doc_id", "left").select("doc_id", "n_shingles", F.coalesce("component_id", "doc_id").alias("component_id"))


def _round_by_round(index: _Index, entries: DataFrame, chosen: DataFrame) -> tuple[DataFrame, DataFrame]:
    """(links, refused pairs) where some list is long: links inside blocks first, then between one set of each component, round
    by round, so that blocks of near copies grow into one component in work that grows with the list; then the pairs of
    blocks that are still open."""
    percent = index.percent
    checked = index.checked(_within(in_blocks(entries, chosen, True)))
    links = cut(checked.where("linked").select("a", "b").unionByName(index.same))
    failed = checked.where("NOT linked").select("a", "b")
    comp = components(links)
    tokens = chosen.where(F.col("size") > BLOCK).select("token")
    before = None
    while True:
        alone = index.named(comp, tokens).groupBy("token", "comp").agg(F.min(F.struct("n", "place", "node")).alias("r"))
        alone = cut(alone.select("token", "comp", "r.n", "r.place", "r.node"))
        now = alone.count()
        if before is not None and 4 * now > 3 * before:
            break
        before = now
        lists_now, longest = _chosen(alone, percent)
        more = index.checked(_within(in_blocks(alone, lists_now, longest > BLOCK))).where("linked").select("a", "b")
        if more.isEmpty():
            break
        links = cut(links.unionByName(more))
        comp = components(comp.select(F.col("node").alias("a"), F.col("component").alias("b")).unionByName(more))
    rest = cut(index.named(comp, tokens))
    crossed = index.checked(_placed(rest, *_chosen(rest, percent), percent))
    return links.unionByName(crossed.where("linked").select("a", "b")), failed.unionByName(crossed.where("NOT linked").select("a", "b"))


def jaccard_pairs(docs: DataFrame, size: int = SIZE, percent: int = PERCENT) -> tuple[DataFrame, DataFrame]:
    """The join itself: (a, b) of all links between different sets, each set named by its smallest document, and the
    membership (doc_id, node) of the documents.  Equal sets are linked by membership alone."""
    index = _Index(docs, size, percent)
    entries = index.named()
    placed = _placed(entries.withColumn("refused", F.lit(None).cast("array<long>")), *_chosen(entries, percent), percent)
    found = index.checked(placed, every=True)
    return found.where("linked").select("a", "b"), index.member


def op1_ngram_jaccard_join(spark: SparkSession, sf_dir: str) -> DataFrame:
    return jaccard_components(table(spark, sf_dir, "documents"))


OP1_SQL = r"""
WITH RECURSIVE w AS (
  SELECT doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') AS words FROM documents
), s AS (
  SELECT DISTINCT doc_id, array_to_string(words[i:i + 3], ' ') AS sh
  FROM (SELECT doc_id, words, unnest(range(1, greatest(1, len(words) - 3) + 1)) AS i FROM w WHERE len(words) > 0)
), n AS (
  SELECT doc_id, count(*) AS n FROM s GROUP BY doc_id
), p AS (
  SELECT x.doc_id AS a, y.doc_id AS b, count(*) AS c FROM s x JOIN s y ON x.sh = y.sh AND x.doc_id <> y.doc_id GROUP BY 1, 2
), link AS (
  SELECT a, b FROM p JOIN n na ON a = na.doc_id JOIN n nb ON b = nb.doc_id WHERE 100 * c >= 85 * (na.n + nb.n - c)
), reach(doc_id, other) AS (
  SELECT doc_id, doc_id FROM documents UNION SELECT reach.doc_id, link.b FROM reach JOIN link ON reach.other = link.a
), comp AS (
  SELECT doc_id, min(other) AS component_id FROM reach GROUP BY doc_id
)
SELECT comp.doc_id AS doc_id, coalesce(n, 0) AS n_shingles, component_id FROM comp LEFT JOIN n ON comp.doc_id = n.doc_id
"""


def keep_one_per_group(docs: DataFrame, size: int = 5, percent: int = 80) -> DataFrame:
    """`docs` with the smallest document of each component (all rows of its id) and the rows without an id.  A stage
    takes five words and 0.8; SIZE and PERCENT are what op1's contract fixes."""
    group = cut(jaccard_components(docs, size, percent).where("doc_id <> component_id").select("doc_id").distinct())
    return without_ids(docs, group)
