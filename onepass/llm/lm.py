"""Language-model scores by a weighted backoff automaton.

Word counts cover all training documents.  Of pairs and triples every one that
occurs ``LEAST_COUNT`` times is kept, whatever the size of the corpus.

Probabilities: a word's is (c + 0.1) / (N + 0.1 (V + 1)); a longer n-gram's is
(c - D) / c(history), and the rest of the history's mass goes to the shorter
history by its backoff weight, the weight of its failure arc.

``Automaton`` holds the whole model in memory; it serves small corpora.
``score_documents`` has its states and arcs in shards by hash, which are rows of
compressed blocks: counts of n-grams are merged within a shard, and a state's
failure weight is made of what its n-grams send to its shard.  To score, texts
are taken in units; a unit asks the shards for the states and arcs that its
texts can take, and each text runs through these from left to right.  Blocks of
sorted codes keep exchanges small, no shard has hot keys, as a unit asks for an
n-gram once, and nothing that grows with the corpus reaches the driver.  Bit
tables of a fixed size keep n-grams that are surely not kept out of the
exchanges; they never change a result.
"""

from __future__ import annotations

from dataclasses import dataclass, field
from itertools import groupby

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import text as tx
from .store import Tables

LEAST_COUNT = 2
#: Bits of a code that choose its place in a bit table.
BITS = 27
ADD, DISCOUNT = 0.1, 0.5
U = np.uint64
START, END = (int(tx.mix(np.array([x], U)).view(np.int64)[0]) for x in (0x57A7, 0xE0D))


def remainder(id_col: str, parts: int) -> Column:
    """crc32 of the id as text, modulo ``parts``; null for a null id."""
    return F.crc32(F.col(id_col).cast("string").cast("binary")) % parts


def _tokens(w: tx.Words) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the words of each text and one end each, and where each text's begin."""
    h, n = w.hashes().view(np.int64), w.counts()
    of = w.of + np.arange(len(w.of))
    out = np.empty(len(h) + len(n), np.int64)
    ends = of[1:] - 1
    keep = np.ones(len(out), bool)
    keep[ends] = False
    out[keep], out[ends] = h, END
    return out, of


class _Counter:
    """Counts of 64-bit codes, merged as they grow and sent on in sorted batches."""

    def __init__(self, name: str, most: int = 1 << 21):
        self.name, self.most = name, most
        self.held: list[tuple[np.ndarray, np.ndarray]] = []
        self.size = 0

    def add(self, codes: np.ndarray):
        if len(codes):
            self.held.append(np.unique(codes, return_counts=True))
            self.size += len(self.held[-1][0])
        if self.size > self.most:
            yield from self.flush()

    def flush(self):
        if self.held:
            c, n = (np.concatenate(x) for x in zip(*self.held))
            codes, place = np.unique(c, return_inverse=True)
            counts = np.bincount(place, n, len(codes)).astype(np.int64)
            self.held, self.size = [], 0
            for i in range(0, len(codes), 100_000):
                yield pa.RecordBatch.from_arrays([pa.array(codes[i : i + 100_000]), pa.array(counts[i : i + 100_000])], names=[self.name, "c"])


def _count_words(batches):
    held = _Counter("code")
    for b in batches:
        for w in tx.each_chunk(b.column(0), tx.LOWER):
            yield from held.add(_tokens(w)[0])
    yield from held.flush()


@dataclass
class Model:
    """``words``: hashes of numbered words, sorted; ``counts`` of each.  A gram's code is its history's number * width + its last word."""

    total: int
    vocabulary: int
    words: np.ndarray
    counts: np.ndarray
    #: order 2: history is a word; order 3: history is the place of a pair in ``pairs``
    pairs: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    pair_counts: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    triples: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    triple_counts: np.ndarray = field(default_factory=lambda: np.zeros(0, np.int64))
    documents: int = 0

    @property
    def width(self) -> int:
        """One more than the number of words: the last number is the start of a text."""
        return len(self.words) + 1

    def numbers(self, hashes: np.ndarray) -> np.ndarray:
        """Number of each word, -1 without one."""
        if not len(self.words):
            return np.full(len(hashes), -1)
        at = np.minimum(np.searchsorted(self.words, hashes), len(self.words) - 1)
        return np.where(self.words[at] == hashes, at, -1)

    def unigram(self, c):
        return np.log10((np.asarray(c) + ADD) / (self.total + ADD * (self.vocabulary + 1)))


def _place(sorted_codes: np.ndarray, codes: np.ndarray) -> np.ndarray:
    if not len(sorted_codes):
        return np.full(len(codes), -1)
    at = np.minimum(np.searchsorted(sorted_codes, codes), len(sorted_codes) - 1)
    return np.where(sorted_codes[at] == codes, at, -1)


def _histories(m: Model, w: tx.Words) -> tuple[np.ndarray, np.ndarray]:
    """Number of each token, and of the word before it (the start where there is none)."""
    h, of = _tokens(w)
    n = m.numbers(h)
    before = np.empty_like(n)
    before[1:] = n[:-1]
    before[of[:-1]] = m.width - 1
    return n, before


def _count_grams(shared, order: int):
    def run(batches):
        m = shared.value
        held = _Counter("code")
        for b in batches:
            for w in tx.each_chunk(b.column(0), tx.LOWER):
                n, before = _histories(m, w)
                ok = (n >= 0) & (before >= 0)
                code = before * m.width + n
                if order == 3:
                    pair = _place(m.pairs, code)
                    ok[1:] &= (pair[1:] >= 0) & (pair[:-1] >= 0) & (before[1:] != m.width - 1)
                    ok[:1] = False
                    code[1:] = pair[:-1] * m.width + n[1:]
                yield from held.add(code[ok])
        yield from held.flush()

    return run


def train(texts: DataFrame) -> tuple[Model, DataFrame, Tables]:
    """The model of ``texts(body)`` in memory, for ``Automaton``, and the counts ``(code, c)`` of all its tokens."""
    tables = Tables(texts.sparkSession)
    sc = texts.sparkSession.sparkContext

    def counted(run) -> DataFrame:
        return texts.mapInArrow(run, "code long, c long").groupBy("code").agg(F.sum("c").alias("c"))

    counts = tables.save(counted(_count_words))
    total, vocabulary = counts.agg(F.coalesce(F.sum("c"), F.lit(0)), F.count("*")).first()
    model = Model(total, vocabulary, *_pulled(counts.filter(F.col("c") >= LEAST_COUNT)))
    model.documents = next((r.c for r in counts.filter(F.col("code") == END).collect()), 0)
    for order, names in ((2, ("pairs", "pair_counts")), (3, ("triples", "triple_counts"))):
        found = counted(_count_grams(sc.broadcast(model), order)).filter(F.col("c") >= LEAST_COUNT)
        for name, x in zip(names, _pulled(found)):
            setattr(model, name, x)
    return model, counts, tables


def _pulled(df: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Codes and counts in order of code."""
    t = df.select("code", "c").toArrow()
    code, c = (t.column(k).to_numpy() for k in (0, 1))
    order = np.argsort(code)
    return code[order], c[order]


class Automaton:
    """States are histories: 0 is empty, then words and pairs that have continuations of their own."""

    def __init__(self, m: Model):
        self.model = m
        w = m.width
        self.unigrams = m.unigram(m.counts)
        end = int(m.numbers(np.array([END]))[0])
        arcs: list[dict[int, tuple[float, int]]] = [{}]
        self.fail, self.weight = [0], [0.0]
        heads, tails = m.pairs // w, m.pairs % w
        word_state: dict[int, int] = {}
        for h in np.unique(heads).tolist():
            word_state[h] = len(arcs)
            arcs.append({})
            self.fail.append(0)
            self.weight.append(0.0)
        pair_state: dict[int, int] = {}
        for p in np.unique(m.triples // w).tolist():
            pair_state[p] = len(arcs)
            arcs.append({})
            self.fail.append(word_state.get(int(tails[p]), 0))
            self.weight.append(0.0)
        self.after_word = np.zeros(w, np.int64)
        for h, s in word_state.items():
            self.after_word[h] = s
        history = np.append(m.counts, m.documents)
        pair_log: dict[tuple[int, int], float] = {}
        for k, (u, v, c) in enumerate(zip(heads.tolist(), tails.tolist(), m.pair_counts.tolist())):
            lp = float(np.log10((c - DISCOUNT) / history[u]))
            pair_log[u, v] = lp
            after = 0 if v == end else pair_state.get(k) or word_state.get(v, 0)
            arcs[word_state[u]][v] = (lp, after)
        for u, s in word_state.items():
            self.weight[s] = self._rest(arcs[s], lambda v: self.unigrams[v])
        for code, c in zip(m.triples.tolist(), m.triple_counts.tolist()):
            p, v = divmod(code, w)
            k = int(_place(m.pairs, np.array([int(tails[p]) * w + v]))[0])
            after = 0 if v == end else (pair_state.get(k, 0) if k >= 0 else 0) or word_state.get(v, 0)
            arcs[pair_state[p]][v] = (float(np.log10((c - DISCOUNT) / m.pair_counts[p])), after)
        for p, s in pair_state.items():
            t = int(tails[p])
            back = self.weight[word_state[t]] if t in word_state else 0.0
            self.weight[s] = self._rest(arcs[s], lambda v: pair_log.get((t, v), back + self.unigrams[v]))
        self.arcs = arcs
        self.start = word_state.get(w - 1, 0)

    @staticmethod
    def _rest(arcs: dict[int, tuple[float, int]], shorter) -> float:
        """log10 of the mass left to the shorter history over what that gives to words without an arc."""
        kept = sum(10.0 ** lp for lp, _ in arcs.values())
        below = sum(10.0 ** float(shorter(v)) for v in arcs)
        return float(np.log10(max(1 - kept, 1e-12) / max(1 - below, 1e-12)))

    def score(self, numbers: list[int], unigrams: list[float]) -> float:
        """One traversal; a word without a number adds what its failure arcs weigh."""
        arcs, fail, weight, after_word = self.arcs, self.fail, self.weight, self._after
        s, total = self.start, 0.0
        for w, one in zip(numbers, unigrams):
            while s:
                arc = arcs[s].get(w)
                if arc is not None:
                    total += arc[0]
                    s = arc[1]
                    break
                total += weight[s]
                s = fail[s]
            else:
                total += one
                s = after_word[w]
        return total

    @property
    def _after(self) -> list[int]:
        if not hasattr(self, "_after_list"):
            # The last place is that of -1, a word without a number: no history.
            self._after_list = [*self.after_word[:-1].tolist(), 0]
        return self._after_list


class Bits:
    """A bit table that is sent compressed and unpacked once by each worker."""

    def __init__(self, table: np.ndarray):
        self.raw = pa.compress(table, codec="zstd", asbytes=True)
        self.size = len(table)

    def table(self) -> np.ndarray:
        return np.frombuffer(pa.decompress(self.raw, self.size, codec="zstd", asbytes=True), np.uint8)


def _maybe(table: np.ndarray, codes: np.ndarray) -> np.ndarray:
    """False where a code is surely not in the table."""
    place = codes.view(U) >> U(64 - BITS)
    return (table[place >> U(3)] >> (place & U(7)).astype(np.uint8)) & 1 > 0


def _pairs(h: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The token before each one, and the code of both."""
    before = np.empty_like(h)
    before[1:] = h[:-1]
    before[of[:-1]] = START
    return before, _code(PAIR, before, h).view(np.int64)


def _triples(pair: np.ndarray, of: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where triples end, and the code of each: of its first and its last pair."""
    inner = np.ones(len(pair), bool)
    inner[of[:-1]] = False
    at = np.flatnonzero(inner)
    return at, _code(TRIPLE, pair[at - 1], pair[at]).view(np.int64)


# Rows of the tables that hold the model, and of what asks it.  A row has the entries of one shard, which a range of the
# 64-bit codes is: ``keys`` ascending, as differences, and some integers for each in ``vals``, all compressed.
ROWS = "space int, shard int, kind int, unit long, n long, total long, keys binary, vals binary"
WORD, PAIR, TRIPLE, TEXT = range(4)
# Kinds, in the order in which a shard reads them.
COUNT, OWN, LOWER, BIT, LATER, ASK, ANSWER, BODY = range(8)
#: Tokens for each shard of pairs and triples, about; the most bits of a code that name a shard, and those of words.
SHARD_TOKENS, SHARD_BITS, WORD_BITS = 1 << 20, 17, 10
#: Entries that are merged at a time, and tokens of a unit of texts that is scored at a time.
MERGED, UNIT = 1 << 21, 1 << 20
#: Parts of the texts, by a hash, that are scored one after another, so that exchanges take less disk at a time; all are scored.
ROUNDS = 2


def packed(*columns: np.ndarray) -> bytes:
    """Integers of 64 bits, a column after another, by planes of equal bytes."""
    return pa.compress(np.concatenate([np.ascontiguousarray(x).view(np.uint8).reshape(len(x), 8).T.ravel() for x in columns]), codec="zstd", asbytes=True)


def unpacked(raw: bytes, n: int, columns: int = 1) -> list[np.ndarray]:
    planes = np.frombuffer(pa.decompress(raw, n * 8 * columns, codec="zstd", asbytes=True), np.uint8).reshape(columns, 8, n)
    return [np.ascontiguousarray(x.T).view(U).ravel() for x in planes]


def _keys(raw: bytes, n: int) -> np.ndarray:
    return np.cumsum(unpacked(raw, n)[0], dtype=U)


def _batches(rows):
    """Record batches of a few megabytes."""
    names = [x.split()[0] for x in ROWS.split(", ")]
    kinds = [pa.int32()] * 3 + [pa.int64()] * 3 + [pa.binary()] * 2
    held, size = [], 0

    def batch():
        return pa.RecordBatch.from_arrays([pa.array(x, t) for x, t in zip(zip(*held), kinds)], names=names)

    for r in rows:
        held.append(r)
        size += 100 + len(r[6] or b"") + len(r[7] or b"")
        if size > 4 << 20:
            yield batch()
            held, size = [], 0
    if held:
        yield batch()


def _sharded(space: int, kind: int, bits: int, key: np.ndarray, columns: tuple, unit: int = 0, codes: np.ndarray | None = None):
    """Rows of entries in ascending order of ``key``, which also says the shard; n-grams go by their ascending ``codes`` instead."""
    code = key if codes is None else codes
    cuts = np.concatenate([np.searchsorted(code, np.arange(1 << bits, dtype=U) << U(64 - bits)) if bits else [0], [len(code)]])
    for shard in np.flatnonzero(np.diff(cuts)).tolist():
        i, j = int(cuts[shard]), int(cuts[shard + 1])
        k, rest = key[i:j], [x[i:j] for x in columns]
        if codes is not None:
            order = np.argsort(k, kind="stable")
            k, rest = k[order], [x[order] for x in rest]
        yield space, shard, kind, unit, j - i, int(rest[-1].sum()) if kind == COUNT else 0, packed(np.diff(k, prepend=U(0))), packed(*rest) if rest else None


def _shards(batches):
    """``(space, shard)`` and its rows, of a partition that is sorted by both, kind and unit."""
    rows = (r for b in batches for r in zip(*(c.to_pylist() for c in b.columns)))
    return groupby(rows, key=lambda r: r[:2])


def _by_shard(df: DataFrame) -> DataFrame:
    return df.repartition("space", "shard").sortWithinPartitions("space", "shard", "kind", "unit")


class _Counts:
    """Codes, two parts of each, and counts, merged as they grow."""

    def __init__(self):
        self.held, self.size, self.most = [], 0, MERGED

    def add(self, code, *parts_and_count) -> None:
        self.held.append((code, *parts_and_count))
        self.size += len(code)
        if self.size > self.most:
            self.held = [self.merged()]
            self.size = len(self.held[0][0])
            self.most = 2 * self.size + MERGED

    def merged(self) -> tuple[np.ndarray, ...]:
        code, *parts, c = (np.concatenate(x) for x in zip(*self.held))
        if len(self.held) == 1 and (code[1:] > code[:-1]).all():
            return code, *parts, c
        code, first, place = np.unique(code, return_index=True, return_inverse=True)
        return code, *(x[first] for x in parts), np.bincount(place, c, len(code)).astype(U)


def _summed(key: np.ndarray, *columns: np.ndarray) -> tuple[np.ndarray, ...]:
    """Sums of each column for each distinct key, in ascending order."""
    keys, place = np.unique(key, return_inverse=True)
    return keys, *(np.bincount(place, x, len(keys)).astype(U) for x in columns)


def _lookup(sorted_codes: np.ndarray, codes: np.ndarray, *columns: np.ndarray) -> list[np.ndarray]:
    """Values of codes; 0 for one that is not there."""
    at = _place(sorted_codes, codes)
    return [np.where(at >= 0, x[at], U(0)) if len(x) else np.zeros(len(codes), U) for x in columns]


class _Outbox:
    """Entries that the shards of a task send on, gathered so that few rows carry many."""

    def __init__(self, space: int, kind: int, bits: int):
        self.to, self.held, self.size = (space, kind, bits), [], 0

    def add(self, key: np.ndarray, *columns: np.ndarray):
        self.held.append((key, *columns))
        self.size += len(key)
        if self.size > MERGED // 2:
            yield from self.flush()

    def flush(self):
        if self.held:
            key, *columns = (np.concatenate(x) for x in zip(*self.held))
            order = np.argsort(key, kind="stable")
            yield from _sharded(*self.to, key[order], tuple(x[order] for x in columns))
            self.held, self.size = [], 0


def _counted(found, rows):
    """``rows`` of the merged counts of what is ``found``, some millions of entries at a time."""
    held = _Counts()
    for x in found:
        held.add(*x)
        if held.size > MERGED // 2 and len(held.held) == 1:
            yield from rows(*held.held[0])
            held = _Counts()
    if held.held:
        yield from rows(*held.merged())


def _word_rows(batches):
    def found():
        for b in batches:
            for w in tx.each_chunk(b.column(0), tx.LOWER):
                code, c = np.unique(_tokens(w)[0].view(U), return_counts=True)
                yield code, c.astype(U)

    yield from _batches(_counted(found(), lambda code, c: _sharded(WORD, COUNT, WORD_BITS, code, (c,))))


def _code(space: int, a: np.ndarray, b: np.ndarray) -> np.ndarray:
    """Of a pair or triple, from its two parts."""
    return tx.mix(a.view(U) * tx.ODD[38 + 2 * space] + b.view(U) * tx.ODD[39 + 2 * space] + U(space + 1))


def _gram_rows(shared, space: int, bits: int):
    """Counts of the pairs or triples whose parts may be frequent enough, with both parts."""

    def found(batches):
        table = shared.value.table()
        for batch in batches:
            for w in tx.each_chunk(batch.column(0), tx.LOWER):
                h, of = _tokens(w)
                before, code = _pairs(h, of)
                if space == PAIR:
                    a, b = before, h
                    ok = _maybe(table, h)
                    ok &= (before == START) | _maybe(table, before)
                else:
                    at, triple = _triples(code, of)
                    a, b = code[at - 1], code[at]
                    ok = _maybe(table, code)
                    ok, code = ok[at - 1] & ok[at], triple
                codes, first, c = np.unique(code[ok].view(U), return_index=True, return_counts=True)
                yield codes, a[ok][first].view(U), b[ok][first].view(U), c.astype(U)

    def run(batches):
        yield from _batches(_counted(found(batches), lambda code, a, b, c: _sharded(space, COUNT, bits, a, (b, c), codes=code)))

    return run


def _piece(space: int, shard: int, bits: int, code: np.ndarray) -> tuple:
    """The shard's part of the bit table: a bit for the first ``BITS`` bits of each code."""
    size = 1 << BITS - bits
    flags = np.zeros(size, bool)
    flags[(code >> U(64 - BITS)).astype(np.int64) - shard * size] = True
    return space, shard, BIT, 0, len(code), 0, pa.compress(np.packbits(flags, bitorder="little"), codec="zstd", asbytes=True), None


def _kept_words(batches):
    """All words with their counts, and the bits of those that occur often enough."""

    def rows():
        for (space, shard), group in _shards(batches):
            held = _Counts()
            for *_, n, _, keys, vals in group:
                held.add(_keys(keys, n), unpacked(vals, n)[0])
            code, c = held.merged()
            yield space, shard, COUNT, 0, len(code), int(c.sum()), packed(np.diff(code, prepend=U(0))), packed(c)
            yield _piece(space, shard, WORD_BITS, code[c >= LEAST_COUNT])

    yield from _batches(rows())


def _kept_grams(above: int, bits: int, below: int):
    """The n-grams that occur often enough; what they add to their histories; and what asks for the counts of their shorter n-grams."""

    def run(batches):
        def rows():
            own, later = (_Outbox(above - 1, kind, below) for kind in (OWN, LATER))
            for (space, shard), group in _shards(batches):
                held = _Counts()
                for *_, n, _, keys, vals in group:
                    a, (b, c) = _keys(keys, n), unpacked(vals, n, 2)
                    code = _code(space, a, b)
                    order = np.argsort(code)
                    held.add(code[order], a[order], b[order], c[order])
                code, a, b, c = held.merged()
                ok = c >= LEAST_COUNT
                code, a, b, c = code[ok], a[ok], b[ok], c[ok]
                yield space, shard, COUNT, 0, len(code), int(c.sum()), packed(np.diff(code, prepend=U(0))), packed(c)
                yield _piece(space, shard, bits, code)
                yield from own.add(*_summed(a, 2 * c - U(1), np.ones(len(a), U)))
                yield from later.add(b, a)
            yield from own.flush()
            yield from later.flush()

        yield from _batches(rows())

    return run


def _lower_counts(word_bits: int, pair_bits: int):
    """For each history, the counts of the last parts of its n-grams, summed."""

    def run(batches):
        def rows():
            sent = {WORD: _Outbox(WORD, LOWER, word_bits), PAIR: _Outbox(PAIR, LOWER, pair_bits)}
            for (space, _), group in _shards(batches):
                code = count = np.zeros(0, U)
                held = _Counts()
                for _, _, kind, _, n, _, keys, vals in group:
                    if kind == COUNT:
                        code, count = _keys(keys, n), unpacked(vals, n)[0]
                    else:
                        held.add(*_summed(unpacked(vals, n)[0], _lookup(code, _keys(keys, n), count)[0]))
                if held.held:
                    yield from sent[space].add(*held.merged())
            for x in sent.values():
                yield from x.flush()

        yield from _batches(rows())

    return run


def _merged(batches):
    """One row a shard: of each code its count, what its own n-grams add, their number, and the counts of their shorter ones."""

    def rows():
        for (space, shard), group in _shards(batches):
            held = {k: [] for k in (COUNT, OWN, LOWER)}
            for _, _, kind, _, n, _, keys, vals in group:
                held[kind].append((_keys(keys, n), *unpacked(vals, n, 2 if kind == OWN else 1)))
            # All histories are words or pairs that are kept, or the start, which is not counted.
            code = np.unique(np.concatenate([c[0] for x in held.values() for c in x]))
            columns = []
            for kind in (COUNT,) if space == TRIPLE else (COUNT, OWN, LOWER):
                found = _summed(*(np.concatenate(c) for c in zip(*held[kind]))) if held[kind] else (code[:0],) * (3 if kind == OWN else 2)
                columns += _lookup(found[0], code, *found[1:])
            yield space, shard, COUNT, 0, len(code), 0, packed(np.diff(code, prepend=U(0))), packed(*columns)

    yield from _batches(rows())


@dataclass
class Arcs:
    """The model: a row for each shard of the three spaces, the shared bit tables, and the sizes of all."""

    rows: DataFrame
    total: int
    vocabulary: int
    documents: int
    shared: tuple
    bits: int


def _table(rows: DataFrame, space: int, bits: int) -> np.ndarray:
    """The bit table of the kept codes, from its parts."""
    found = rows.filter((F.col("kind") == BIT) & (F.col("space") == space)).select("shard", "keys").toArrow()
    size = (1 << BITS - bits) // 8
    out = np.zeros((1 << BITS) // 8, np.uint8)
    for shard, raw in zip(found.column("shard").to_pylist(), found.column("keys").to_pylist()):
        out[shard * size : (shard + 1) * size] = np.frombuffer(pa.decompress(raw, size, codec="zstd", asbytes=True), np.uint8)
    return out


def arcs(texts: DataFrame, tables: Tables) -> Arcs:
    """The model of ``texts(body)`` as tables."""
    sc = texts.sparkSession.sparkContext
    words = tables.save(_by_shard(texts.mapInArrow(_word_rows, ROWS)).mapInArrow(_kept_words, ROWS), free=True)
    total, vocabulary = words.filter(F.col("kind") == COUNT).agg(F.coalesce(F.sum("total"), F.lit(0)), F.coalesce(F.sum("n"), F.lit(0))).first()
    bits = max(0, min(SHARD_BITS, int(total // SHARD_TOKENS).bit_length()))

    def grams(space: int, table: np.ndarray, below: int) -> DataFrame:
        found = texts.mapInArrow(_gram_rows(table, space, bits), ROWS)
        return tables.save(_by_shard(found).mapInArrow(_kept_grams(space, bits, below), ROWS), free=True)

    word_bits = sc.broadcast(Bits(_table(words, WORD, WORD_BITS)))
    pairs = grams(PAIR, word_bits, WORD_BITS)
    word_bits.unpersist()
    pair_bits = sc.broadcast(Bits(_table(pairs, PAIR, bits)))
    triples = grams(TRIPLE, pair_bits, bits)
    triple_bits = sc.broadcast(Bits(_table(triples, TRIPLE, bits)))
    every = words.union(pairs).union(triples)
    lower = every.filter((F.col("kind") == LATER) | (F.col("kind") == COUNT) & (F.col("space") != TRIPLE))
    lower = tables.save(_by_shard(lower).mapInArrow(_lower_counts(WORD_BITS, bits), ROWS), free=True)
    rows = tables.save(_by_shard(every.filter(F.col("kind").isin(COUNT, OWN)).union(lower)).mapInArrow(_merged, ROWS), free=True)
    tables.drop(words, pairs, triples, lower)
    return Arcs(rows, total, vocabulary, texts.count(), (pair_bits, triple_bits), bits)


class _Unit:
    """Some texts with the distinct words, pairs and triples that the model may know, and where each token has them."""

    def __init__(self, tokens: list[tuple[np.ndarray, np.ndarray]], pair_bits: np.ndarray, triple_bits: np.ndarray):
        sizes = np.concatenate([np.diff(of) for _, of in tokens])
        self.of = np.concatenate([[0], np.cumsum(sizes)])
        h = np.concatenate([x for x, _ in tokens])
        self.text = np.repeat(np.arange(len(sizes)), sizes)
        before, pair = _pairs(h, self.of)
        self.at, triple = _triples(pair, self.of)
        start = np.array([START]).view(U)
        self.words, place = np.unique(np.concatenate([start, h.view(U)]), return_inverse=True)
        self.start, self.word = place[0], place[1:]
        self.before = np.where(before == START, self.start, np.roll(self.word, 1))
        self.before[self.of[:-1]] = self.start
        self.pairs, self.pair = self._known(pair, pair_bits)
        self.triples, self.triple = self._known(triple, triple_bits)

    @staticmethod
    def _known(code: np.ndarray, bits: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        ok = np.flatnonzero(_maybe(bits, code))
        codes, found = np.unique(code[ok].view(U), return_inverse=True)
        # The last place is that of no n-gram.
        place = np.full(len(code), len(codes))
        place[ok] = found
        return codes, place

    def scores(self, words: list[np.ndarray], pairs: list[np.ndarray], triples: np.ndarray, total: int, vocabulary: int, documents: int):
        """Known tokens, base and score of each text: every token moves from state to state, by an arc or by failure arcs."""
        room = total + ADD * (vocabulary + 1)

        def log_rest(count, own, below):
            return np.where(own > 0, np.log10(np.maximum(1 - own / 2 / np.maximum(count, 1), 1e-12) / np.maximum(1 - below, 1e-12)), 0.0)

        count, own, n, lower = (x.astype(float) for x in words)
        one = np.log10((count + ADD) / room)
        known = count[self.word] > 0
        count[self.start] = documents
        word_rest = log_rest(count, own, (lower + ADD * n) / room)
        # A pair's history is that of its second word.
        c2, own2, n2, lower2 = (np.append(x, 0).astype(float) for x in pairs)
        c3 = np.append(triples, 0).astype(float)
        here, base, last = c2[self.pair], one[self.word], count[self.before]
        with np.errstate(divide="ignore", invalid="ignore"):
            score = np.where(here > 0, np.log10((here - DISCOUNT) / last), word_rest[self.before] + base)
            state = self.pair[self.at - 1]
            below = (lower2[state] - DISCOUNT * n2[state]) / last[self.at]
            found = c3[self.triple]
            score[self.at] = np.where(found > 0, np.log10((found - DISCOUNT) / c2[state]), log_rest(c2[state], own2[state], below) + score[self.at])
        size = len(self.of) - 1
        return [np.bincount(self.text, x, size) for x in (known, base, score)]


def _ask(shared, bits: int):
    """Units of texts, and for each what it asks the shards of the model for."""

    def run(batches):
        from pyspark import TaskContext

        pair_bits, triple_bits = (x.value.table() for x in shared)

        def rows():
            unit = TaskContext.get().partitionId() << 32
            tokens, bodies, size = [], [], 0

            def flush():
                u = _Unit(tokens, pair_bits, triple_bits)
                for space, width, codes in ((WORD, WORD_BITS, u.words), (PAIR, bits, u.pairs), (TRIPLE, bits, u.triples)):
                    yield from _sharded(space, ASK, width, codes, (), unit)
                lengths, ids, flags = (np.concatenate(x) for x in list(zip(*bodies))[1:])
                data = np.concatenate([x for x, *_ in bodies])
                yield TEXT, unit & 0xFFFF ^ unit >> 32, BODY, unit, len(ids), len(data), pa.compress(data, codec="zstd", asbytes=True), packed(lengths, ids, flags)

            for b in batches:
                ids = b.column(0)
                # An id, whether it has none, and whether it is held out.
                flags = np.asarray(ids.is_null().to_numpy(zero_copy_only=False)).astype(U) * U(2) + b.column(2).to_numpy(zero_copy_only=False).astype(U)
                ids = ids.fill_null(0).to_numpy(zero_copy_only=False).astype(np.int64)
                for w in tx.each_chunk(b.column(1), tx.LOWER):
                    tokens.append(_tokens(w))
                    bodies.append((w.data, np.diff(w.bounds), ids[w.first : w.last], flags[w.first : w.last]))
                    size += len(tokens[-1][0])
                    if size >= UNIT:
                        yield from flush()
                        tokens, bodies, size, unit = [], [], 0, unit + 1
            if bodies:
                yield from flush()

        yield from _batches(rows())

    return run


def _answer(batches):
    """What the model has of each code that a unit asks for; zeros of one it does not know."""

    def rows():
        for (space, shard), group in _shards(batches):
            width = 1 if space == TRIPLE else 4
            code, columns = np.zeros(0, U), [np.zeros(0, U)] * width
            for row in group:
                _, _, kind, unit, n, _, keys, vals = row
                if kind == COUNT:
                    code, columns = _keys(keys, n), unpacked(vals, n, width)
                elif kind == ASK:
                    yield space, shard, ANSWER, unit, n, 0, None, packed(*_lookup(code, _keys(keys, n), *columns))
                else:
                    yield row

    yield from _batches(rows())


SCORES = "doc_id long, held_out boolean, n_tokens long, n_known long, base_score double, score double"


def _score(shared, total: int, vocabulary: int, documents: int):
    """The scores of a unit's texts, once all its answers are there; these come sorted by space and shard, its texts last."""

    def run(batches):
        pair_bits, triple_bits = (x.value.table() for x in shared)
        rows = (r for b in batches for r in zip(*(c.to_pylist() for c in b.columns)))
        for _, group in groupby(rows, key=lambda r: r[3]):
            found = {WORD: [], PAIR: [], TRIPLE: []}
            for space, _, _, _, n, size, keys, vals in group:
                if space != TEXT:
                    found[space].append(unpacked(vals, n, 1 if space == TRIPLE else 4))
                    continue
                data = np.frombuffer(pa.decompress(keys, size, codec="zstd", asbytes=True), np.uint8)
                lengths, ids, flags = unpacked(vals, n, 3)
                offsets = np.concatenate([[0], np.cumsum(lengths.astype(np.int64))])
                u = _Unit([_tokens(tx.words(data, offsets, i, j)) for i, j in tx.chunks(offsets)], pair_bits, triple_bits)
                words, pairs = ([np.concatenate(x) for x in zip(*found[k])] or [np.zeros(0, U)] * 4 for k in (WORD, PAIR))
                triples = np.concatenate([np.zeros(0, U), *(x[0] for x in found[TRIPLE])])
                known, base, score = u.scores(words, pairs, triples, total, vocabulary, documents)
                yield pa.RecordBatch.from_arrays(
                    [pa.array(ids.view(np.int64), mask=(flags & U(2)) > 0), pa.array((flags & U(1)) > 0), pa.array(np.diff(u.of)), pa.array(known.astype(np.int64)), pa.array(base), pa.array(score)],
                    names=[x.split()[0] for x in SCORES.split(", ")],
                )

    return run


def score_documents(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", folds: int = 10) -> DataFrame:
    """``(doc_id, held_out, n_tokens, n_known, train_tokens, base_score, score)``, a row for each row of ``docs``.

    Learns from rows whose crc32(id) modulo ``folds`` is not 0.  A null text
    counts as empty: one token, its end.  A null id is held out.  Repeated rows
    count, and are scored, each for itself.  Other columns are not read; an
    empty table gives an empty result.  Words, pairs and triples are told apart
    by 64-bit hashes.
    """
    tables = Tables(docs.sparkSession)
    held = F.coalesce(remainder(id_col, folds) == 0, F.lit(True))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("body"), held.alias("held_out"))
    model = arcs(rows.filter("not held_out").select("body"), tables)
    found = []
    for k in range(ROUNDS):
        some = rows if ROUNDS == 1 else rows.filter(F.pmod(F.xxhash64("doc_id", F.octet_length("body")), F.lit(ROUNDS)) == k)
        asked = some.select("doc_id", "body", "held_out").mapInArrow(_ask(model.shared, model.bits), ROWS)
        answers = _by_shard(model.rows.union(asked)).mapInArrow(_answer, ROWS)
        units = answers.repartition("unit").sortWithinPartitions("unit", "space", "shard")
        found.append(tables.save(units.mapInArrow(_score(model.shared, model.total, model.vocabulary, model.documents), SCORES), free=True))
    out = found[0]
    for x in found[1:]:
        out = out.union(x)
    return tables.finish(
        out.select(
            F.col("doc_id").alias(id_col),
            "held_out",
            "n_tokens",
            "n_known",
            F.lit(model.total).cast("long").alias("train_tokens"),
            "base_score",
            "score",
        )
    )
