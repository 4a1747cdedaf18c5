"""Substring dedup by repeated-phrase automata.

A window is ``WINDOW`` consecutive words of one document.  Each window has an
anchor: the run of ``ANCHOR`` words within it with the least hash.  Equal
windows have equal anchors at equal places, so only windows whose anchor recurs
can recur.

1. Anchors that recur are counted; the rest of the text is out of the question.
2. Consecutive windows with one anchor are a segment of 20 to 32 words.
   Segments of recurring anchors are dealt by anchor.  Before that, each task
   keeps of equal segments the earliest it has seen and marks the others.
   Windows of very frequent anchors are dealt by their own hash instead, so no
   group grows with the corpus.
3. In each shard, passages that occur twice are confirmed on their words and
   compiled into Aho-Corasick automata over word numbers; all segments of the
   shard are streamed through, which locates every occurrence.  In order of
   document and place, the first occurrence of a passage stays.
4. Each document drops the words that later occurrences cover.
"""

from __future__ import annotations

import hashlib
from collections import Counter

import ahocorasick
import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import text as tx

WINDOW, ANCHOR = 20, 8
SPAN = WINDOW - ANCHOR + 1
#: From this many occurrences, an anchor's windows are dealt one by one.
FREQUENT = 4096
#: Words of segments that share an automaton, and segments that a task remembers.
SHARD_WORDS, REMEMBERED = 100_000, 100_000
LAST = (1 << 63) - 1
U = np.uint64


def _least(g: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Value and place of the leftmost least of each ``SPAN`` consecutive hashes."""
    n = len(g) - SPAN + 1
    m, width = g, 1
    while width * 2 <= SPAN:
        m, width = np.minimum(m[:-width], m[width:]), width * 2
    m = np.minimum(m[:n], m[SPAN - width : SPAN - width + n])
    at = np.zeros(n, np.int64)
    for j in range(SPAN - 1, -1, -1):
        at[g[j : j + n] == m] = j
    return m, at + np.arange(n)


def segments(w: tx.Words) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    """Runs of windows with one anchor: first window, last window (word numbers in the chunk), anchor's hash, text."""
    h = w.hashes()
    none = np.zeros(0, np.int64)
    if len(h) < WINDOW:
        return none, none, none.astype(U), none
    m, at = _least(tx.grams(h, ANCHOR))
    ok = np.flatnonzero(tx.whole(w.of, len(h) - WINDOW + 1, WINDOW))
    if not len(ok):
        return none, none, none.astype(U), none
    text = np.searchsorted(w.of, ok, "right") - 1
    new = np.ones(len(ok), bool)
    new[1:] = (at[ok][1:] != at[ok][:-1]) | (text[1:] != text[:-1])
    first = np.flatnonzero(new)
    last = np.append(first[1:], len(ok)) - 1
    return ok[first], ok[last], m[ok[first]], text[first]


def single_spaced(w: tx.Words) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """The words with one space after each, and where each begins and ends."""
    sizes = w.ends - w.starts
    starts = np.cumsum(sizes + 1) - sizes - 1
    out = np.full(int((sizes + 1).sum()), 0x20, np.uint8)
    solid = np.zeros(len(w.data) + 1, np.int8)
    solid[w.starts] += 1
    solid[w.ends] -= 1
    keep = np.cumsum(solid[:-1]).astype(bool)
    place = np.ones(len(out), bool)
    place[starts + sizes] = False
    out[place] = w.data[keep]
    return out, starts, starts + sizes


ANCHORS = "doc_id long, anchor long, n int"


def _anchors(batches):
    for b in batches:
        ids = b.column(0).to_numpy(zero_copy_only=False)
        for w in tx.each_chunk(b.column(1)):
            _, _, a, text = segments(w)
            if len(a):
                order = np.lexsort((a, text))
                a, text = a[order], text[order]
                new = np.ones(len(a), bool)
                new[1:] = (a[1:] != a[:-1]) | (text[1:] != text[:-1])
                at = np.flatnonzero(new)
                n = np.diff(np.append(at, len(a)))
                yield pa.RecordBatch.from_arrays([pa.array(ids[w.first + text[at]]), pa.array(a[at].view(np.int64)), pa.array(n.astype(np.int32))], names=["doc_id", "anchor", "n"])


DEALT = "shard_key long, doc_id long, mark long, start int, n_words int, words string"


class _Sender:
    """Batches of rows to deal; of equal segments a task sends on only what may be the first."""

    def __init__(self):
        self.seen: dict[bytes, tuple] = {}
        self.rows: list[tuple] = []

    def add(self, key: int, place: tuple[int, int, int], n: int, words: bytes) -> None:
        first = self.seen.get(words)
        if first is not None and first <= place:
            if first < place:
                self.rows.append((place[0] ^ place[1], *place, n, None))
            return
        if len(self.seen) >= REMEMBERED:
            self.seen.clear()
        self.seen[words] = place
        self.rows.append((key, *place, n, words))

    def batch(self) -> pa.RecordBatch:
        types = [pa.int64(), pa.int64(), pa.int64(), pa.int32(), pa.int32(), pa.string()]
        cols = list(zip(*self.rows)) if self.rows else [()] * 6
        self.rows = []
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, types)], names=[x.split()[0] for x in DEALT.split(", ")])


def _deal(batches):
    out = _Sender()
    for b in batches:
        ids, marks = (b.column(k).to_numpy(zero_copy_only=False) for k in (0, 2))
        known, frequent = b.column(3), b.column(4)
        for w in tx.each_chunk(b.column(1)):
            some = _flat(known, w)
            if not len(some):
                continue
            a, e, anchor, text = segments(w)
            hit = np.flatnonzero(np.isin(anchor.view(np.int64), some))
            if not len(hit):
                continue
            often = np.isin(anchor.view(np.int64), _flat(frequent, w))
            flat, starts, ends = single_spaced(w)
            raw = flat.tobytes()
            windows = tx.grams(w.hashes(), WINDOW).view(np.int64) if often.any() else None
            for k in hit.tolist():
                i, j, d = int(a[k]), int(e[k]), int(text[k])
                doc, mark, base = int(ids[w.first + d]), int(marks[w.first + d]), int(w.of[d])
                if often[k]:
                    for p in range(i, j + 1):
                        out.add(int(windows[p]), (doc, mark, p - base), WINDOW, raw[starts[p] : ends[p + WINDOW - 1]])
                else:
                    out.add(int(anchor[k].view(np.int64)), (doc, mark, i - base), j - i + WINDOW, raw[starts[i] : ends[j + WINDOW - 1]])
            if len(out.rows) > 20_000:
                yield out.batch()
    yield out.batch()


def _flat(lists: pa.Array, w: tx.Words) -> np.ndarray:
    return np.unique(lists.slice(w.first, w.last - w.first).flatten().to_numpy(zero_copy_only=False).astype(np.int64))


LATER = "doc_id long, mark long, a int, b int"


class Shard:
    """Groups of segments whose passages are compiled into one automaton."""

    def __init__(self):
        self.groups: list[list[tuple]] = []
        self.n_words = 0
        self.later: list[tuple] = []

    def add(self, group: list[tuple]) -> None:
        if len(group) > 1:
            self.groups.append(group)
            self.n_words += sum(r[3] for r in group)

    def run(self) -> None:
        if not self.groups:
            return
        numbers: dict[str, int] = {}
        coded: dict[str, tuple[int, ...]] = {}
        passages: dict[tuple[int, ...], int] = {}
        for group in self.groups:
            for r in group:
                if r[4] not in coded:
                    coded[r[4]] = tuple([numbers.setdefault(x, len(numbers)) for x in r[4].split(" ")])
            for p in self._confirmed([coded[r[4]] for r in group]):
                passages.setdefault(p, len(passages))
        found = ahocorasick.Automaton(ahocorasick.STORE_ANY, ahocorasick.KEY_SEQUENCE)
        for p, k in passages.items():
            found.add_word(p, (k, len(p)))
        if not passages:
            self._clear()
            return
        found.make_automaton()
        occurrences: dict[str, list[tuple[int, int, int]]] = {}
        first: dict[int, tuple] = {}
        for group in self.groups:
            for doc, mark, start, _, words in group:
                if words not in occurrences:
                    occurrences[words] = [(end - n + 1, n, k) for end, (k, n) in found.iter(coded[words])]
                for at, n, k in occurrences[words]:
                    place = (doc, mark, start + at)
                    if first.setdefault(k, place) != place:
                        if self.later and self.later[-1][:2] == place[:2] and self.later[-1][2] <= place[2] <= self.later[-1][3]:
                            a, b = self.later[-1][2:]
                            self.later[-1] = (doc, mark, a, max(b, place[2] + n))
                        else:
                            self.later.append((*place, place[2] + n))
        self._clear()

    def _clear(self) -> None:
        self.groups, self.n_words = [], 0

    @staticmethod
    def _confirmed(group: list[tuple[int, ...]]) -> list[tuple[int, ...]]:
        """Passages of a group that occur twice: whole segments where all are equal, else windows."""
        counts = Counter(group)
        if len(counts) == 1:
            return [group[0]]
        windows: Counter = Counter()
        for words, n in counts.items():
            for i in range(len(words) - WINDOW + 1):
                windows[words[i : i + WINDOW]] += n
        return [p for p, n in windows.items() if n > 1]

    def batch(self) -> pa.RecordBatch:
        cols = list(zip(*self.later)) if self.later else [()] * 4
        self.later = []
        return pa.RecordBatch.from_arrays([pa.array(list(c), t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.int32(), pa.int32()))], names=["doc_id", "mark", "a", "b"])


def _locate(batches):
    shard, group, key = Shard(), [], None
    for b in batches:
        for k, doc, mark, start, n, words in zip(*(c.to_pylist() for c in b.columns)):
            if words is None:
                shard.later.append((doc, mark, start, start + n))
                continue
            if k != key:
                shard.add(group)
                group, key = [], k
                if shard.n_words > SHARD_WORDS:
                    shard.run()
            group.append((doc, mark, start, n, words))
        if len(shard.later) > 20_000:
            yield shard.batch()
    shard.add(group)
    shard.run()
    yield shard.batch()


KEPT = "doc_id long, n_words long, n_removed long, kept_sha256 string, kept_text string"


def _keep(with_text: bool):
    def run(batches):
        for b in batches:
            marks = b.column(2).to_numpy(zero_copy_only=False)
            later = b.column(3)
            for w in tx.each_chunk(b.column(1)):
                raw, starts, ends = single_spaced(w)
                n, rows = w.counts(), []
                for d in range(w.last - w.first):
                    i, j = int(w.of[d]), int(w.of[d + 1])
                    cover = np.zeros(j - i + 1, np.int32)
                    spans = later[w.first + d].as_py() or ()
                    for x in spans:
                        if x["mark"] == marks[w.first + d]:
                            cover[x["a"]] += 1
                            cover[x["b"]] -= 1
                    gone = np.cumsum(cover[:-1]) > 0
                    body = raw[starts[i] : ends[j - 1] + 1] if j > i else raw[:0]
                    if gone.any():
                        body = body[~np.repeat(gone, ends[i:j] - starts[i:j] + 1)]
                    kept = body.tobytes()[:-1]
                    rows.append((int(n[d]), int(gone.sum()), hashlib.sha256(kept).hexdigest(), kept if with_text else None))
                cols = list(zip(*rows))
                arrays = [b.column(0).slice(w.first, len(rows)), *(pa.array(list(c), t) for c, t in zip(cols, (pa.int64(), pa.int64(), pa.string(), pa.string())))]
                yield pa.RecordBatch.from_arrays(arrays, names=[x.split()[0] for x in KEPT.split(", ")])

    return run


def drop_repeats(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_text: bool = False) -> DataFrame:
    """``(doc_id, n_words, n_removed, kept_sha256, kept_text)``, a row for each row of ``docs``.

    A word goes if a window over it has the same words as one that starts
    earlier: in a smaller ``doc_id``, or at an earlier place of the same.  A
    null text has no words.  A null ``doc_id`` comes after all others.  Rows
    that repeat a ``doc_id`` with other texts come in an arbitrary fixed order;
    equal rows are one document.  ``kept_text`` (words joined by one space) is
    null unless asked for.  Other columns are not read; an empty table gives an
    empty result.
    """
    rows = docs.select(F.coalesce(F.col(id_col).cast("long"), F.lit(LAST)).alias("doc_id"), F.col(text_col).alias("body"))
    anchors = rows.mapInArrow(_anchors, ANCHORS)
    often = anchors.groupBy("anchor").agg(F.sum("n").alias("times")).filter("times > 1")
    known = anchors.select("doc_id", "anchor").join(often, "anchor").groupBy("doc_id").agg(F.collect_set("anchor").alias("known"), F.collect_set(F.when(F.col("times") >= FREQUENT, F.col("anchor"))).alias("frequent"))
    empty = F.array().cast("array<bigint>")
    asked = rows.join(known, "doc_id", "left").select("doc_id", "body", F.xxhash64("body").alias("mark"), F.coalesce("known", empty).alias("known"), F.coalesce("frequent", empty).alias("frequent"))
    dealt = asked.mapInArrow(_deal, DEALT).repartition(F.col("shard_key")).sortWithinPartitions("shard_key", "doc_id", "mark", "start")
    later = dealt.mapInArrow(_locate, LATER).groupBy("doc_id").agg(F.collect_set(F.struct("mark", "a", "b")).alias("later"))
    last = rows.join(later, "doc_id", "left").select("doc_id", "body", F.xxhash64("body").alias("mark"), "later")
    out = last.mapInArrow(_keep(with_text), KEPT)
    return out.withColumn("doc_id", F.when(F.col("doc_id") != LAST, F.col("doc_id"))).withColumnRenamed("doc_id", id_col)
