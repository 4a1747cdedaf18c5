"""Benchmark decontamination by spaced-seed hashing.

Tokens are runs of letters and digits, lower-cased.  Each fixed mask looks at
some of a few consecutive token positions and ignores the others, so a
substituted word spoils only the seeds that look at it.  Seeds of documents and
of benchmark items are matched by hash; around each hit the two texts are
aligned without gaps, and verified: some stretch must have at least ``LEAST``
equal tokens (or the whole item, if that is shorter) and at least ``IDENTITY``
of its positions equal.  Such a stretch has a run of 4 equal tokens (E equal
tokens and at most E / 4 others make at most E / 4 + 1 runs), so the last mask
misses none.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as tx
from .fair_mix import word_count
from .store import Tables

# Fixed masks: the positions of consecutive tokens that a seed looks at.
MASKS = ((0, 1, 2, 3, 5, 8, 10), (0, 2, 3, 6, 7, 9, 10), (0, 1, 4, 5, 6, 9, 10), (0, 3, 4, 5, 7, 8, 10), (0, 1, 2, 3))
# Items of fewer than SPAN tokens are looked up whole.
SPAN, LEAST, IDENTITY = 11, 13, 0.8
#: A benchmark of up to so many words is broadcast; beyond, seeds are joined.
BROADCAST_WORDS = 2_000_000
U = np.uint64


def seeds(h: np.ndarray, of: np.ndarray, mask: int) -> tuple[np.ndarray, np.ndarray]:
    """Hash of the seed at each place, and whether it lies within one text."""
    span = MASKS[mask][-1] + 1
    n = len(h) - span + 1
    if n < 1:
        return np.zeros(0, U), np.zeros(0, bool)
    total = np.full(n, tx.ODD[59 + mask])
    for k, j in enumerate(MASKS[mask]):
        total += h[j : j + n] * tx.ODD[k]
    return tx.mix(total), tx.whole(of, n, span)


def lowered(col: pa.Array) -> pa.Array:
    """Lower case of all letters; where the bytes are not UTF-8, of none (``ALNUM_LOWER`` lowers A-Z later)."""
    try:
        return pc.utf8_lower(col)
    except pa.ArrowInvalid:
        return col


class Benchmark:
    """Seeds of all items, sorted by hash, with a bit table that most places of a document fail."""

    def __init__(self, items: list[tuple[int, str | None]]):
        self.ids = [i for i, _ in items]
        self.words: list[np.ndarray] = []
        codes, item, place = [], [], []
        self.short: dict[int, list[int]] = {}
        for k, w in enumerate(w for _, t in items for w in tx.each_chunk(lowered(pa.array([t], pa.string())), tx.ALNUM_LOWER)):
            h = w.hashes()
            self.words.append(h)
            for m in range(len(MASKS)):
                s, _ = seeds(h, w.of, m)
                codes.append(s)
                item.append(np.full(len(s), k))
                place.append(np.arange(len(s)))
            if 0 < len(h) < SPAN:
                self.short.setdefault(len(h), []).append(k)
        code = np.concatenate(codes) if codes else np.zeros(0, U)
        order = np.argsort(code, kind="stable")
        self.code = code[order]
        self.item = np.concatenate(item)[order] if codes else np.zeros(0, np.int64)
        self.place = np.concatenate(place)[order] if codes else np.zeros(0, np.int64)
        self.bits = max(16, int(np.ceil(np.log2(max(1, len(self.code)) * 64))))
        self.table = np.zeros(1 << self.bits, bool)
        self.table[self.code >> U(64 - self.bits)] = True
        self.short_codes = {n: {int(tx.mix(np.array([(self.words[k] * tx.ODD[20 : 20 + n]).sum() + U(n)], U))[0]): k for k in ks} for n, ks in self.short.items()}

    def hits(self, h: np.ndarray, of: np.ndarray) -> list[tuple[int, int, int]]:
        """``(document, item, document place minus item place)`` of all hits, once each; the document is the one that holds the seed."""
        at, item, shift = [np.zeros(0, np.int64)], [np.zeros(0, np.int64)], [np.zeros(0, np.int64)]
        for m in range(len(MASKS)):
            s, ok = seeds(h, of, m)
            maybe = np.flatnonzero(ok & self.table[s >> U(64 - self.bits)]) if len(s) else ()
            if len(maybe):
                lo, hi = np.searchsorted(self.code, s[maybe], "left"), np.searchsorted(self.code, s[maybe], "right")
                n = hi - lo
                k = np.repeat(lo - np.append(0, np.cumsum(n)[:-1]), n) + np.arange(n.sum())
                at.append(np.repeat(maybe, n))
                item.append(self.item[k])
                shift.append(at[-1] - self.place[k])
        for n, codes in self.short_codes.items():
            if len(h) >= n:
                total = np.full(len(h) - n + 1, U(n))
                for j in range(n):
                    total += h[j : len(h) - n + 1 + j] * tx.ODD[20 + j]
                code = tx.mix(total)
                found = np.flatnonzero(np.isin(code, np.array(list(codes), U)) & tx.whole(of, len(total), n))
                at.append(found)
                item.append(np.array([codes[c] for c in code[found].tolist()], np.int64))
                shift.append(found)
        at, item, shift = (np.concatenate(x) for x in (at, item, shift))
        doc = np.searchsorted(of, at, "right") - 1
        return list(map(tuple, np.unique(np.stack([doc, item, shift], 1), axis=0).tolist()))


def overlap(doc: np.ndarray, item: np.ndarray, shift: int) -> int:
    """The most equal tokens of a gapless stretch at this alignment that qualifies; 0 where none does.

    A stretch keeps the required identity where its equal tokens less ``odds``
    for each other one are not negative.  From each end, the furthest such
    start has the most equal tokens.
    """
    a, b = max(0, -shift), min(len(item), len(doc) - shift)
    if b <= a:
        return 0
    same = item[a:b] == doc[a + shift : b + shift]
    equal = np.append(0, np.cumsum(same))
    if equal[-1] < min(LEAST, len(item)):
        return 0
    odds = round(IDENTITY / (1 - IDENTITY))
    score = np.append(0, np.cumsum(np.where(same, 1, -odds)))
    start = np.searchsorted(-np.minimum.accumulate(score), -score, "left")
    most = int((equal - equal[start]).max())
    return most if most >= min(LEAST, len(item)) else 0


FOUND = "doc_id long, contaminated boolean, n_items long, items array<long>, equal_tokens long"


def _rows(ids: pa.Array, per_doc: list[dict[int, int]]) -> pa.RecordBatch:
    items = [sorted(x) for x in per_doc]
    return pa.RecordBatch.from_arrays(
        [ids, pa.array([bool(x) for x in items], pa.bool_()), pa.array([len(x) for x in items], pa.int64()), pa.array(items, pa.list_(pa.int64())), pa.array([max(x.values(), default=0) for x in per_doc], pa.int64())],
        names=[x.split()[0] for x in FOUND.split(", ")],
    )


def _scan(shared):
    def run(batches):
        bench = shared.value
        for b in batches:
            for w in tx.each_chunk(lowered(b.column(1)), tx.ALNUM_LOWER):
                h = w.hashes()
                per_doc: list[dict[int, int]] = [{} for _ in range(w.last - w.first)]
                for d, item, at in bench.hits(h, w.of):
                    i, j = int(w.of[d]), int(w.of[d + 1])
                    n = overlap(h[i:j], bench.words[item], at - i)
                    if n:
                        k = bench.ids[item]
                        per_doc[d][k] = max(n, per_doc[d].get(k, 0))
                yield _rows(b.column(0).slice(w.first, len(per_doc)), per_doc)

    return run


SEEDS = "row_id long, mark long, code long, place int, short int"


def _seed_rows(lengths):
    """Seeds of each text, and its runs of the lengths in ``lengths`` (None: only itself, if it is short)."""

    def run(batches):
        for b in batches:
            ids, marks = (b.column(k).to_numpy(zero_copy_only=False) for k in (0, 2))
            for w in tx.each_chunk(lowered(b.column(1)), tx.ALNUM_LOWER):
                h = w.hashes()
                text = w.text_of_word()
                parts = []
                for m in range(len(MASKS)):
                    s, ok = seeds(h, w.of, m)
                    at = np.flatnonzero(ok)
                    parts.append((s[at], at, np.zeros(len(at), np.int32)))
                for n in lengths if lengths is not None else range(1, SPAN):
                    if len(h) >= n:
                        total = np.full(len(h) - n + 1, U(n))
                        for j in range(n):
                            total += h[j : len(h) - n + 1 + j] * tx.ODD[20 + j]
                        ok = tx.whole(w.of, len(total), n)
                        if lengths is None:
                            ok &= w.counts()[text[: len(total)]] == n
                        at = np.flatnonzero(ok)
                        parts.append((tx.mix(total[at]), at, np.full(len(at), n, np.int32)))
                code, at, n = (np.concatenate(x) for x in zip(*parts))
                d = text[at] if len(at) else at
                yield pa.RecordBatch.from_arrays([pa.array(ids[w.first + d]), pa.array(marks[w.first + d]), pa.array(code.view(np.int64)), pa.array((at - w.of[d]).astype(np.int32)), pa.array(n)], names=[x.split()[0] for x in SEEDS.split(", ")])

    return run


def _verify(batches):
    for b in batches:
        rows = []
        texts = {}
        for col in ("body", "item_text"):
            for w in tx.each_chunk(lowered(b.column(col)), tx.ALNUM_LOWER):
                h = w.hashes()
                texts.update({(col, w.first + d): h[w.of[d] : w.of[d + 1]] for d in range(w.last - w.first)})
        for k, shift in enumerate(b.column("shift").to_pylist()):
            rows.append(overlap(texts["body", k], texts["item_text", k], shift))
        yield pa.RecordBatch.from_arrays([b.column("row_id"), b.column("mark"), b.column("item"), pa.array(rows, pa.int64())], names=["row_id", "mark", "item", "n"])


NONE = -(1 << 63)


def find_leaks(docs: DataFrame, benchmark: DataFrame, id_col: str = "doc_id", text_col: str = "text", item_col: str = "item_id", item_text: str = "text", broadcast_words: int = BROADCAST_WORDS) -> DataFrame:
    """``(doc_id, contaminated, n_items, items, equal_tokens)``, a row for each row of ``docs``.

    ``items`` are the ids of the benchmark items found, in order;
    ``equal_tokens`` the most of one overlap.  Null texts, on either side, have
    no tokens and match nothing; items with a null id are not looked for.
    Items that repeat an id are one item with several texts.  Rows that repeat
    a ``doc_id`` are judged each for itself.  Other columns are not read; empty
    tables give no rows or no findings.
    """
    items = benchmark.filter(F.col(item_col).isNotNull()).select(F.col(item_col).cast("long").alias("item"), F.col(item_text).alias("item_text"))
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("body"))
    size = items.agg(F.coalesce(F.sum(word_count(F.col("item_text"))), F.lit(0))).first()[0]
    if size <= broadcast_words:
        shared = docs.sparkSession.sparkContext.broadcast(Benchmark([(r.item, r.item_text) for r in items.distinct().collect()]))
        return rows.mapInArrow(_scan(shared), FOUND).withColumnRenamed("doc_id", id_col)
    return _by_join(rows, items.distinct()).withColumnRenamed("doc_id", id_col)


def _by_join(rows: DataFrame, items: DataFrame) -> DataFrame:
    tables = Tables(rows.sparkSession)
    marked = rows.select(F.coalesce("doc_id", F.lit(NONE)).alias("row_id"), "body", F.xxhash64("body").alias("mark"))
    wanted = tables.save(items.select(F.col("item").alias("row_id"), F.col("item_text").alias("body"), F.xxhash64("item_text").alias("mark")).mapInArrow(_seed_rows(None), SEEDS))
    lengths = sorted(r.short for r in wanted.filter("short > 0").select("short").distinct().collect())
    mine = marked.distinct().mapInArrow(_seed_rows(lengths), SEEDS)
    theirs = wanted.select("code", F.col("row_id").alias("item"), F.col("mark").alias("item_mark"), F.col("place").alias("item_place"))
    met = mine.join(theirs, "code").select("row_id", "mark", "item", "item_mark", (F.col("place") - F.col("item_place")).alias("shift")).distinct()
    item_texts = items.select("item", F.xxhash64("item_text").alias("item_mark"), "item_text")
    checked = met.join(item_texts, ["item", "item_mark"]).join(marked.distinct(), ["row_id", "mark"]).select("row_id", "mark", "item", "shift", "body", "item_text").mapInArrow(_verify, "row_id long, mark long, item long, n long")
    best = checked.filter("n > 0").groupBy("row_id", "mark").agg(F.array_sort(F.collect_set("item")).alias("items"), F.max("n").alias("equal_tokens"))
    out = marked.select("row_id", "mark").join(best, ["row_id", "mark"], "left")
    return out.select(F.when(F.col("row_id") != NONE, F.col("row_id")).alias("doc_id"), F.col("items").isNotNull().alias("contaminated"), F.when(F.col("items").isNull(), 0).otherwise(F.size("items")).cast("long").alias("n_items"), F.coalesce("items", F.array().cast("array<bigint>")).alias("items"), F.coalesce("equal_tokens", F.lit(0)).cast("long").alias("equal_tokens"))
