"""Language identification by cross-parsing.

For each language a suffix automaton holds labelled text.  A text is parsed
against each automaton into the longest phrases that occur in it; the language
that needs the fewest phrases per character wins.  Long texts are parsed in
pieces of ``PIECE`` bytes, every byte once, many pieces side by side: all
automata are one transition table, and a step moves all pieces by one byte.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from . import text as tx
from .lm import remainder

#: Bytes of labelled text per language that its automaton holds, and labelled rows that are looked at for them.
TRAIN_BYTES, TRAIN_ROWS = 30_000, 2_000
PIECE, SIDE_BY_SIDE = 512, 8192
#: Classes of bytes: separators and digits and punctuation are one each; letters and bytes above ASCII stand.
CLASS = np.zeros(256, np.int32)
for _b in range(256):
    _c = chr(_b)
    if tx.SPACE[_b] or (_b < 128 and not _c.isalnum()):
        CLASS[_b] = 0
    elif _b < 128 and _c.isdigit():
        CLASS[_b] = 1
    elif _b < 128:
        CLASS[_b] = 2 + ord(_c.lower()) - 97
    else:
        CLASS[_b] = 28 + _b - 128
WIDTH = 156


class SuffixAutomaton:
    """Transitions of the minimal automaton of all substrings of ``codes``, built online."""

    def __init__(self, codes):
        nexts: list[dict[int, int]] = [{}]
        link, length, last = [-1], [0], 0
        for c in codes:
            cur = len(nexts)
            nexts.append({})
            link.append(0)
            length.append(length[last] + 1)
            p = last
            while p >= 0 and c not in nexts[p]:
                nexts[p][c] = cur
                p = link[p]
            if p >= 0:
                q = nexts[p][c]
                if length[p] + 1 == length[q]:
                    link[cur] = q
                else:
                    clone = len(nexts)
                    nexts.append(dict(nexts[q]))
                    link.append(link[q])
                    length.append(length[p] + 1)
                    while p >= 0 and nexts[p].get(c) == q:
                        nexts[p][c] = clone
                        p = link[p]
                    link[q] = link[cur] = clone
            last = cur
        self.nexts = nexts

    def table(self, width: int = WIDTH) -> np.ndarray:
        t = np.full((len(self.nexts), width), -1, np.int32)
        for s, arcs in enumerate(self.nexts):
            for c, q in arcs.items():
                t[s, c] = q
        return t


class Parser:
    """The automata of all languages as one table; a missing transition holds -1."""

    def __init__(self, texts: dict[str, bytes]):
        self.texts = texts
        self.langs = sorted(texts)
        tables, roots, at = [], [], 0
        # Columns are the classes of bytes that occur, and a last one for all others.
        seen = np.unique(np.concatenate([np.zeros(0, np.int32), *(CLASS[np.frombuffer(x, np.uint8)] for x in texts.values())]))
        self.width = len(seen) + 1
        column = np.full(WIDTH, len(seen), np.int32)
        column[seen] = np.arange(len(seen))
        self.codes = column[CLASS]
        for lang in self.langs:
            t = SuffixAutomaton(self.codes[np.frombuffer(texts[lang], np.uint8)].tolist()).table(self.width)
            t[t >= 0] += at
            tables.append(t)
            roots.append(at)
            at += len(t)
        self.table = np.concatenate(tables).ravel() if tables else np.zeros(0, np.int32)
        self.roots = np.array(roots, np.int32)

    def __reduce__(self):
        # The texts are far smaller than the table, which each worker builds once.
        return Parser, (self.texts,)

    def phrases(self, data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
        """Phrases of each text under each language, and its number of symbols."""
        n = len(offsets) - 1
        first = np.concatenate([np.arange(a, max(b, a + 1), PIECE) for a, b in zip(offsets[:-1], offsets[1:])]) if n else np.zeros(0, np.int64)
        owner = np.repeat(np.arange(n), np.maximum(1, -(-np.diff(offsets) // PIECE)))
        whole = first == offsets[owner]
        for _ in range(3):  # a piece begins on a character
            inner = np.flatnonzero(~whole & (first < offsets[owner + 1]))
            first[inner] += data[first[inner]] & 0xC0 == 0x80
        sizes = np.where(np.append(owner[1:], -1) == owner, np.append(first[1:], 0), offsets[owner + 1]) - first
        total = np.zeros((n, len(self.langs)), np.int64)
        order = np.argsort(-sizes, kind="stable")
        codes = self.codes[data]
        for k in range(0, len(order), SIDE_BY_SIDE):
            some = order[k : k + SIDE_BY_SIDE]
            np.add.at(total, owner[some], self._parse(codes, first[some], sizes[some]))
        return total, np.diff(offsets)

    def _parse(self, codes: np.ndarray, first: np.ndarray, sizes: np.ndarray) -> np.ndarray:
        width, roots = len(self.langs), self.roots[None, :]
        state = np.repeat(roots, len(first), 0)
        count = np.zeros((len(first), width), np.int32)
        live = len(first)
        for i in range(int(sizes[0]) if len(sizes) else 0):
            while live and sizes[live - 1] <= i:
                live -= 1
            c = codes[first[:live] + i][:, None]
            to = self.table[state[:live] * self.width + c]
            stuck = to < 0
            # An open phrase ends before this symbol, which opens the next; one the language has never seen is a phrase itself.
            again = self.table[roots * self.width + c]
            count[:live] += stuck & (state[:live] != roots)
            count[:live] += stuck & (again < 0)
            state[:live] = np.where(stuck, np.where(again < 0, roots, again), to)
        return count + (state != roots)


PREDICTED = "doc_id long, lang_pred string, score double, phrases array<long>"


def _letters(data: np.ndarray, at: np.ndarray) -> np.ndarray:
    """Which texts have a letter, by their Unicode categories."""
    plain = np.zeros(len(data) + 1, np.int64)
    np.cumsum((CLASS[data] >= 2) & (data < 128), out=plain[1:])
    has = plain[at[1:]] > plain[at[:-1]]
    for d in np.flatnonzero(~has & (at[1:] > at[:-1])).tolist():
        has[d] = any(map(str.isalpha, data[at[d] : at[d + 1]].tobytes().decode("utf-8", "ignore")))
    return has


def _identify(shared, names: list[str], first: int):
    def run(batches):
        parser = shared.value
        langs = np.array([*parser.langs, "und"], object)
        for b in batches:
            data, offsets = tx.utf8(b.column(1))
            for i, j in tx.chunks(offsets, 1 << 20):
                piece = data[offsets[i] : offsets[j]]
                at = offsets[i : j + 1] - offsets[i]
                letters = _letters(piece, at)
                if parser.langs:
                    total, size = parser.phrases(piece, at)
                    best = np.where(letters, total.argmin(1), len(parser.langs))
                    rate = total / np.maximum(size, 1)[:, None]
                    # How sure: a softmax of what the phrases would cost to name, per symbol.
                    weight = np.exp(-40 * (rate - rate.min(1, keepdims=True)))
                    score = np.where(letters, weight.max(1) / weight.sum(1), 0.0)
                else:
                    total, best, score = np.zeros((j - i, 0), np.int64), np.zeros(j - i, np.int64), np.zeros(j - i)
                lists = pa.ListArray.from_arrays(pa.array(np.arange(0, total.size + 1, max(1, total.shape[1]), dtype=np.int32) if total.size else np.zeros(j - i + 1, np.int32)), pa.array(total.ravel()))
                carried = [b.column(k).slice(i, j - i) for k in range(first, b.num_columns)]
                yield pa.RecordBatch.from_arrays([b.column(0).slice(i, j - i), pa.array(langs[best], pa.string()), pa.array(score), lists, *carried], names=["doc_id", "lang_pred", "score", "phrases", *names])

    return run


def train(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", folds: int = 4, fold: int = 2) -> Parser:
    """Automata from labelled rows whose crc32(id) modulo ``folds`` is not ``fold``.

    A bounded sample: of each language, rows in a fixed pseudo-random order
    until ``TRAIN_BYTES`` are reached, among ``TRAIN_ROWS`` rows at most; rows of
    over a third of the bytes come after all shorter ones, with their first
    third.  Every language with a labelled text that is not empty is learnt.
    """
    third = TRAIN_BYTES // 3
    size = F.octet_length("body")
    labelled = docs.select(F.col(id_col).alias("i"), F.col(text_col).alias("body"), F.col(lang_col).cast("string").alias("lang")).filter(F.col("lang").isNotNull() & (size > 0) & (remainder("i", folds) != fold))
    labelled = labelled.select("lang", (size > third).alias("long"), F.xxhash64("i", "body").alias("key"), F.least(size, F.lit(third)).alias("size"), F.substring("body", 1, third).alias("body"))
    # Of many rows, about four times those looked at, by their key, are put in order.
    shares = [(r.lang, r.long, int(min(1.0, 4 * TRAIN_ROWS / r.n) * 1_000_000) + 1) for r in labelled.groupBy("lang", "long").agg(F.count("*").alias("n")).collect()]
    if not shares:
        return Parser({})
    some = labelled.join(F.broadcast(docs.sparkSession.createDataFrame(shares, "lang string, long boolean, share int")), ["lang", "long"]).filter(F.pmod("key", F.lit(1_000_000)) < F.col("share"))
    each = Window.partitionBy("lang").orderBy("long", "key")
    before = F.coalesce(F.sum(F.col("size") + 1).over(each.rowsBetween(Window.unboundedPreceding, -1)), F.lit(0))
    some = some.select("lang", F.row_number().over(each).alias("n"), before.alias("before"), "body").filter((F.col("n") <= TRAIN_ROWS) & (F.col("before") <= TRAIN_BYTES))
    texts: dict[str, list[bytes]] = {}
    for r in sorted(some.select("lang", "n", "body").collect(), key=lambda r: (r.lang, r.n)):
        texts.setdefault(r.lang, []).append(r.body.encode()[:third])
    return Parser({lang: b" ".join(x)[:TRAIN_BYTES] for lang, x in texts.items()})


def identify(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", lang_col: str = "lang", folds: int = 4, fold: int = 2, parser: Parser | None = None, carry: tuple[str, ...] = ()) -> DataFrame:
    """``(doc_id, held_out, lang_pred, score, phrases)``, a row for each row of ``docs``.

    ``und`` where the text is null or has no letter, or where no labelled text
    was given.  Ties go to the first language by name.  ``score`` is the share
    of the winner in a softmax over phrases per symbol, 0 for ``und``; phrases
    are in order of the languages' names.  A null id is neither learnt from nor
    held out.  Repeated rows give equal rows; other columns are not read; an
    empty table gives an empty result.  Columns named in ``carry`` come along,
    as ``carried_`` and their name.
    """
    parser = parser or train(docs, id_col, text_col, lang_col, folds, fold)
    shared = docs.sparkSession.sparkContext.broadcast(parser)
    # The text goes to the workers once, also where it is to come along.
    more = [F.col(c).alias(f"carried_{c}") for c in carry if c != text_col]
    body = f"carried_{text_col}"
    rows = docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias(body), *more)
    first = 1 if text_col in carry else 2
    names = rows.columns[first:]
    schema = T.StructType([*T.StructType.fromDDL(PREDICTED).fields, *rows.schema.fields[first:]])
    out = rows.mapInArrow(_identify(shared, names, first), schema)
    held = F.coalesce(remainder("doc_id", folds) == fold, F.lit(False))
    return out.select(F.col("doc_id").alias(id_col), held.alias("held_out"), "lang_pred", "score", "phrases", *names)
