"""Licence scan: Dice coefficient over word bigrams between parts of a text and licence templates.

Compared are every line, and for a template of n words every run of n words (fewer at the end of
the text) that begins with one of the template's bigrams: so notices in a paragraph, wrapped ones
and whole licences are found as well. The size bounds prune: Dice 2|A&B| / (|A| + |B|) reaches the
threshold t only where t/(2-t) |B| <= |A| <= (2-t)/t |B|, and only if t/(2-t) |B| of the template's
bigrams are there at all, which few texts hold.
"""

from __future__ import annotations

import re
from collections.abc import Iterable, Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import thrifty
from .license_texts import templates

TEMPLATES = templates()
THRESHOLD = 0.9

_WORD = re.compile(r"[^\W_]+")
_U = np.uint64


def words(text: str) -> list[str]:
    """Lower-cased runs of letters and digits."""
    return _WORD.findall(text.lower())


class Templates:
    """Templates by number, and an index from their bigrams to them."""

    def __init__(self, given: Iterable[tuple[str, str]], threshold: float):
        if not 0 < threshold <= 1:
            raise ValueError("threshold must be in (0, 1]")
        self.threshold = threshold
        parts = [(i, words(t)) for i, t in sorted(given)]
        parts = [(i, w) for i, w in parts if len(w) > 1]  # one word has no bigram
        self.ids = [i for i, _ in parts]
        self.codes = {w: j for j, w in enumerate(sorted({x for _, ws in parts for x in ws}))}
        self.n_words = np.array([len(w) for _, w in parts], np.int64)
        pairs = [sorted({self.codes[a] * len(self.codes) + self.codes[b] for a, b in zip(w, w[1:])}) for _, w in parts]
        self.n_grams = np.array([len(p) for p in pairs], np.int64)
        low = threshold / (2 - threshold)
        self.least, self.most = low * self.n_grams - 1e-9, self.n_grams / low + 1e-9
        self.known = np.unique(np.concatenate([np.array(p, np.int64) for p in pairs])) if pairs else np.empty(0, np.int64)
        # Templates of each known bigram, one after the other.
        owner = [[] for _ in self.known]
        for t, p in enumerate(pairs):
            for at in np.searchsorted(self.known, p):
                owner[at].append(t)
        self.first = np.cumsum([0, *map(len, owner)])
        self.owner = np.array([t for o in owner for t in o], np.int64)

    def coded(self, text: str) -> tuple[np.ndarray, np.ndarray]:
        """A number for each word of a text, the templates' words first, and for each line the place of its first word."""
        out: list[np.ndarray] = []
        starts, at = [0], 0
        codes, get, n = self.codes, self.codes.get, len(self.codes)
        for line in text.lower().split("\n"):
            found = _WORD.findall(line)
            if found:
                out.append(np.fromiter((get(w) if w in codes else n + (hash(w) & 0x3FFFFFFFFFFFFFFF) for w in found), np.int64, len(found)))
            at += len(found)
            starts.append(at)
        return (np.concatenate(out) if out else np.empty(0, np.int64)), np.array(starts)

    def matches(self, text: str | None) -> list[tuple[float, str, str, int]]:
        """(dice, licence, 'line' or 'window', line number or place of the first word) of all parts that reach the threshold."""
        if not text or not len(self.known):
            return []
        code, lines = self.coded(text)
        if len(code) < 2:
            return []
        v = len(self.codes)
        a, b = code[:-1], code[1:]
        both = np.flatnonzero((a < v) & (b < v))
        pair = a[both] * v + b[both]
        at = np.minimum(np.searchsorted(self.known, pair), len(self.known) - 1)
        is_known = self.known[at] == pair
        place, at = both[is_known], at[is_known]
        if not len(place):
            return []
        many = self.first[at + 1] - self.first[at]
        hit = np.repeat(np.arange(len(place)), many)
        owner = self.owner[np.repeat(self.first[at], many) + np.arange(len(hit)) - np.repeat(np.cumsum(many) - many, many)]
        enough = np.flatnonzero(np.bincount(owner, minlength=len(self.ids)) >= self.least)
        if not len(enough):
            return []
        gram = a.astype(_U) * _U(0x9E3779B97F4A7C15) + (b.astype(_U) ^ (b.astype(_U) >> _U(31))) * _U(0xC2B2AE3D27D4EB4F)
        line_of = np.searchsorted(lines, np.arange(len(code)), "right") - 1
        out = []
        for t in enough.tolist():
            own = hit[owner == t]
            p, g = place[own], at[own]
            n = int(self.n_words[t])
            # Windows: from a bigram of the template on.
            ends = np.searchsorted(p, p + n - 1)
            for i in np.flatnonzero(ends - np.arange(len(p)) >= self.least[t]).tolist():
                out += self._scored(t, gram[p[i] : p[i] + n - 1], g[i : ends[i]], "window", int(p[i]))
            # Lines: bigrams with both words in one line.
            inside = line_of[p] == line_of[p + 1]
            q, r, line = p[inside], g[inside], line_of[p[inside]]
            if not len(line):
                continue
            cut = np.flatnonzero(np.concatenate(([True], line[1:] != line[:-1])))
            for x, y in zip(cut, np.append(cut[1:], len(line)), strict=True):
                if y - x >= self.least[t]:
                    k = int(line[x])
                    out += self._scored(t, gram[lines[k] : lines[k + 1] - 1], r[x:y], "line", k)
        return out

    def _scored(self, t: int, grams: np.ndarray, shared: np.ndarray, unit: str, at: int) -> list[tuple[float, str, str, int]]:
        size = len(np.unique(grams))
        if not self.least[t] <= size <= self.most[t]:
            return []
        dice = 2.0 * len(np.unique(shared)) / float(size + int(self.n_grams[t]))
        return [(dice, self.ids[t], unit, at)] if dice >= self.threshold else []

    def best(self, text: str | None) -> tuple[str | None, float, str | None, int | None, str]:
        """Licence, dice, unit and place of the best part, and all licences found, comma-joined."""
        found = self.matches(text)
        if not found:
            return None, 0.0, None, None, ""
        dice, name, unit, at = min(found, key=lambda m: (-m[0], *m[1:]))
        return name, dice, unit, at, ",".join(sorted({m[1] for m in found}))


def _scanning(given, threshold: float):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        index = Templates(given.value, threshold)
        for batch in batches:
            found = [index.best(t) for t in batch.column(1).to_pylist()]
            columns = [pa.array([f[j] for f in found], kind) for j, kind in enumerate((pa.string(), pa.float64(), pa.string(), pa.int64(), pa.string()))]
            yield pa.record_batch([batch.column(0), *columns], names=["doc_id", "license", "dice", "unit", "place", "licenses"])

    return run


def read_templates(table: DataFrame, id_col: str = "id", text_col: str = "text") -> list[tuple[str, str]]:
    """Templates from a table, for licences whose texts are too long to be listed here; it has to fit the driver."""
    return [(r[0], r[1]) for r in table.select(id_col, text_col).filter(F.col(id_col).isNotNull() & F.col(text_col).isNotNull()).toLocalIterator()]


def scan_licenses(
    docs: DataFrame,
    given: Iterable[tuple[str, str]] | dict[str, str] | None = None,
    threshold: float = THRESHOLD,
    id_col: str = "doc_id",
    text_col: str = "text",
) -> DataFrame:
    """Best licence of each document: doc_id, license, dice, unit, place, licenses.

    unit and place tell the part: a line by its number, a window by the place of its first word, both
    from 0; licenses are all that reach the threshold. Ties go to the first identifier in
    alphabetical order, then to lines, then to the earlier part. Null and empty texts, and texts
    without a match, give a null licence with dice 0 and no licenses. Repeated rows give repeated
    results; other columns are ignored. Templates are pairs of identifier and text, or a dict; one
    with fewer than two words matches nothing.
    """
    pairs = sorted(given.items() if isinstance(given, dict) else TEMPLATES if given is None else given)
    Templates([], threshold)  # a bad threshold fails here and not in a task
    sent = docs.sparkSession.sparkContext.broadcast(pairs)  # stated templates, not data
    kind = docs.schema[id_col].dataType.simpleString()
    return docs.select(F.col(id_col).alias("doc_id"), F.col(text_col).alias("text")).mapInArrow(
        thrifty(_scanning(sent, threshold)), f"doc_id {kind}, license string, dice double, unit string, place bigint, licenses string"
    )
