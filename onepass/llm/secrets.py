"""Secrets in texts: fixed patterns, and a comparison of two character Markov models.

Both models are of order 2 over classes of characters, add-half smoothed: one
of random strings, one of ordinary identifiers.  They are trained from labelled
samples.  A token is a secret if the log-likelihood ratio per transition is
above a threshold.
"""

from __future__ import annotations

import hashlib
import re
import string
from collections.abc import Iterable

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

# Fixed patterns.
ASSIGN = re.compile(r"""(password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", re.ASCII | re.IGNORECASE)
ACCESS = re.compile(r"AKIA[A-Z0-9]+")
HEX = re.compile(r"[0-9a-f]+")
LONG_HEX = re.compile(r"[0-9a-f]{16,}")
CANDIDATE = re.compile(r"[A-Za-z0-9+/_=-]{16,}")
KINDS = ("assign", "access", "hex", "markov")
CHARS = string.ascii_letters + string.digits + "+/_=-"
ORDER = 2
THRESHOLD = 0.5
#: Labelled samples that the default detector is trained on, of each label.
SAMPLES = 4000


def random_strings(n: int, seed: int = 1) -> list[str]:
    """Samples of the label "random": keys over the usual alphabets."""
    rng = np.random.default_rng(seed)
    alphabets = [string.ascii_letters + string.digits, string.ascii_letters + string.digits + "+/", string.digits + "abcdef", string.ascii_uppercase + string.digits, string.ascii_letters + string.digits + "_-"]
    return ["".join(rng.choice(list(alphabets[k % len(alphabets)]), rng.integers(16, 48))) for k in range(n)]


def identifiers(n: int, seed: int = 2) -> list[str]:
    """Samples of the label "ordinary": words joined in the ways of identifiers, paths and numbered names."""
    rng = np.random.default_rng(seed)
    heads = "b c d f g h l m n p r s t v w st tr pr th ch sh qu br cl gr pl sp".split()
    hearts = "a e i o u ea ou io ai er or en an in on".split()
    tails = "n r s t d l m ng nt st tion ment ble ing ly ed es".split()

    def word() -> str:
        return "".join(str(rng.choice(part)) for _ in range(rng.integers(1, 4)) for part in ((heads, hearts) if rng.random() < 0.6 else (hearts, tails)))

    out = []
    for k in range(n):
        w = [word() for _ in range(rng.integers(2, 6))]
        form = k % 7
        s = ("_".join(w), "-".join(w), w[0] + "".join(x.title() for x in w[1:]), "/".join(w), "".join(w), "_".join(w).upper(), "".join(w).title() + str(rng.integers(0, 2100)))[form]
        out.append(s)
    return out


class Markov:
    """Log-probability ratios of character transitions, and the sums of whole tokens."""

    def __init__(self, random: Iterable[str], ordinary: Iterable[str]):
        self.n = len(CHARS)
        self.code = np.full(128, 0, np.int64)
        for k, c in enumerate(CHARS):
            self.code[ord(c)] = k
        p, q = (self._fit(x) for x in (random, ordinary))
        self.ratio = (p - q).ravel()

    def _fit(self, samples: Iterable[str]) -> np.ndarray:
        n = self.n
        three, two = np.full((n, n, n), 0.0), np.full((n, n), 0.5)
        for s in samples:
            c = self.code[np.frombuffer(s.encode("ascii"), np.uint8)]
            np.add.at(two, (c[:-1], c[1:]), 1)
            np.add.at(three, (c[:-2], c[1:-1], c[2:]), 1)
        base = two / two.sum(1, keepdims=True)
        # A context is trusted by its own count against a fixed weight of the shorter context.
        weight = 20.0
        return np.log((three + weight * base[None]) / (three.sum(2, keepdims=True) + weight))

    def score(self, token: str) -> float:
        """Mean log-likelihood ratio of a transition; above 0 favours "random".  Shorter than 3 characters: 0."""
        c = self.code[np.frombuffer(token.encode("ascii"), np.uint8)]
        if len(c) < 3:
            return 0.0
        return float(self.ratio[(c[:-2] * self.n + c[1:-1]) * self.n + c[2:]].mean())


_default: list[Markov] = []


def default_model() -> Markov:
    if not _default:
        _default.append(Markov(random_strings(SAMPLES), identifiers(SAMPLES)))
    return _default[0]


def base_spans(text: str) -> list[tuple[int, int, int]]:
    """``(start, kind, end)`` by the fixed patterns, in order of start and kind."""
    out = []
    if "=" in text or ":" in text:
        out += [(m.start(), 0, m.end()) for m in ASSIGN.finditer(text) if m.end(2) - m.start(2) >= 12]
    if "AKIA" in text:
        out += [(m.start(), 1, m.end()) for m in ACCESS.finditer(text) if m.end() - m.start() >= 18]
    out += [(m.start(), 2, m.end()) for m in LONG_HEX.finditer(text)]
    return sorted(out)


def all_spans(text: str, base: list[tuple[int, int, int]], model: Markov, threshold: float = THRESHOLD) -> list[tuple[int, int, int]]:
    """The base spans and those that the models add: likely random tokens that no base span covers."""
    more = []
    for m in CANDIDATE.finditer(text):
        a, b = m.span()
        token = m[0]
        if any(s <= a and b <= e for s, _, e in base):
            continue
        if model.score(token) > threshold:
            more.append((a, 3, b))
    return sorted(base + more) if more else base


def _said(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


SPANS = "doc_id long, n_assign long, n_access long, n_hex long, base_sha256 string, spans string, redacted string"


def _scan(model: Markov, threshold: float, redact: bool):
    def run(batches):
        for b in batches:
            ids, rows, held, first = b.column(0), [], 0, 0
            texts = b.column(1)
            for k in range(len(texts)):
                text = texts[k].as_py() or ""
                base = base_spans(text)
                every = all_spans(text, base, model, threshold)
                kinds = [x[1] for x in base]
                rows.append((kinds.count(0), kinds.count(1), kinds.count(2), hashlib.sha256(_said(base).encode()).hexdigest(), _said(every), redacted(text, every) if redact else None))
                held += len(text)
                if held > 8 << 20 or k == len(texts) - 1:
                    cols = list(zip(*rows))
                    types = [pa.int64()] * 3 + [pa.string()] * 3
                    arrays = [ids.slice(first, len(rows)), *(pa.array(list(c), t) for c, t in zip(cols, types))]
                    yield pa.RecordBatch.from_arrays(arrays, names=[x.split()[0] for x in SPANS.split(", ")])
                    first, rows, held = k + 1, [], 0

    return run


def redacted(text: str, spans: list[tuple[int, int, int]], mark: str = "[SECRET]") -> str:
    """``text`` with each stretch that spans cover replaced by ``mark``."""
    out, at = [], 0
    for a, _, b in spans:
        if a >= at:
            out += [text[at:a], mark]
        at = max(at, b)
    return "".join([*out, text[at:]])


def find_secrets(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", model: Markov | None = None, threshold: float = THRESHOLD, redact: bool = False) -> DataFrame:
    """``(doc_id, n_assign, n_access, n_hex, base_sha256, spans, redacted)``, a row for each row of ``docs``.

    Offsets are code points, ends exclusive; the span of an assignment is the
    whole match.  A null text counts as empty: no spans.  ``redacted`` is null
    unless asked for.  Repeated rows give equal rows; other columns are not
    read; an empty table gives an empty result.
    """
    scan = _scan(model or default_model(), threshold, redact)
    return docs.select(F.col(id_col).cast("long").alias("doc_id"), F.col(text_col).alias("body")).mapInArrow(scan, SPANS)


def redact_documents(docs: DataFrame, text_col: str = "text", model: Markov | None = None, threshold: float = THRESHOLD) -> DataFrame:
    """``docs`` with secrets in ``text_col`` replaced, and a column ``changed``; all other columns pass through.

    A null text stays null.  A column of that name that ``docs`` already has is replaced.
    """
    docs = docs.drop("changed")
    model = model or default_model()
    place = docs.columns.index(text_col)

    def run(batches):
        for b in batches:
            texts, changed = [], []
            for x in b.column(place):
                text = x.as_py()
                spans = all_spans(text, base_spans(text), model, threshold) if text else []
                texts.append(redacted(text, spans) if spans else text)
                changed.append(bool(spans))
            columns = [pa.array(texts, pa.string()) if k == place else c for k, c in enumerate(b.columns)]
            yield pa.RecordBatch.from_arrays([*columns, pa.array(changed, pa.bool_())], names=[*b.schema.names, "changed"])

    return docs.mapInArrow(run, T.StructType([*docs.schema.fields, T.StructField("changed", T.BooleanType())]))
