"""Language identification by bit-sliced Bloom filters of character n-grams.

Slot j of the filter is a bit mask over languages, as many words of 64 bits as these need: bit l
is set if an n-gram of language l hashes to j. The AND of an n-gram's slots is the mask of all languages that hold it. Per-language counts
of set bits, corrected for the filter's false positives, decide.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, Window
from pyspark.sql import functions as F

from .common import staged, thrifty

#: Bounds of the training sample: texts for each language, code points of a text to be eligible.
TRAIN_PER_LANGUAGE = 400
TRAIN_MAX_CHARS = 10_000
ORDERS = (1, 2, 3, 4)
SLOTS = 1 << 20
PROBES = 3
#: An n-gram belongs to the languages where its rate is at least this share of its highest rate.
SHARE = 0.3
MIN_COUNT = 3
#: Texts scored below this are rejected by keep_recognised.
MIN_SCORE = 0.05

_U = np.uint64


def _mix(x: np.ndarray) -> np.ndarray:
    x = (x ^ (x >> _U(33))) * _U(0xFF51AFD7ED558CCD)
    return x ^ (x >> _U(29))


def letter_codes(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Lower-cased code points of all texts, everything but letters as 0, and the text of each.

    A 0 stands before and after each text, so that no n-gram spans two texts.
    """
    joined = "\0" + "\0".join(t.lower() for t in texts) + "\0"
    codes = np.frombuffer(joined.encode("utf-32-le", "surrogatepass"), np.uint32)
    owner = np.zeros(len(codes), np.int32)
    ends = np.cumsum([len(t.lower()) + 1 for t in texts])
    owner[ends[:-1]] = 1
    return codes, np.cumsum(owner)


_LETTER = np.zeros(0x110000, bool)


def _letters() -> np.ndarray:
    if not _LETTER[97]:
        _LETTER[[i for i in range(0x110000) if not 0xD800 <= i < 0xE000 and chr(i).isalpha()]] = True
    return _LETTER


def grams(texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
    """Hashes of the n-grams of all texts, word edges included, and the text of each."""
    codes, owner = letter_codes(texts)
    x = np.where(_letters()[codes], codes, 0).astype(_U)
    blank = x == 0
    keep = ~(blank[1:] & blank[:-1])  # squeeze what lies between words into one edge
    keep = np.concatenate(([True], keep))
    x, owner, blank = x[keep], owner[keep], blank[keep]
    out_h, out_o = [], []
    h = _mix(x + _U(1))
    run = h.copy()
    for order in range(1, max(ORDERS) + 1):
        if order > 1:
            if len(x) < order:
                break
            run = _mix(run[:-1] * _U(0x9E3779B97F4A7C15) + h[order - 1 :])
        if order in ORDERS:
            m = len(run)
            # No n-gram with an edge inside, none of an edge alone.
            ok = ~blank[:m] if order == 1 else np.ones(m, bool)
            for j in range(1, order - 1):
                ok &= ~blank[j : j + m]
            if order > 1:
                ok &= ~(blank[:m] & blank[order - 1 :])
            ok &= owner[:m] == owner[order - 1 :] if order > 1 else True
            out_h.append(run[ok] ^ _U(order))
            out_o.append(owner[:m][ok])
    if not out_h:
        return np.empty(0, _U), np.empty(0, np.int32)
    return np.concatenate(out_h), np.concatenate(out_o)


def _slots(h: np.ndarray, probe: int) -> np.ndarray:
    return (_mix(h + _U(0x632BE59BD9B4E019 * (probe + 1) % 2**64)) & _U(SLOTS - 1)).astype(np.int64)


@dataclass
class Model:
    languages: list[str]
    filt: np.ndarray  # language mask of each slot: a row of words of 64 bits for each 64 languages
    false_positive: np.ndarray  # of each language's slice

    def counts(self, texts: list[str]) -> tuple[np.ndarray, np.ndarray]:
        """Corrected n-gram counts, text by language, and all n-grams of each text."""
        n, k = len(texts), len(self.languages)
        h, owner = grams(texts)
        total = np.bincount(owner, minlength=n).astype(float)
        hits = np.zeros((n, k))
        at = [_slots(h, p) for p in range(PROBES)]
        for word in range(len(self.filt)):
            mask = self.filt[word][at[0]]
            for x in at[1:]:
                mask &= self.filt[word][x]
            for language in range(64 * word, min(k, 64 * word + 64)):
                one = (mask >> _U(language % 64)) & _U(1)
                hits[:, language] = np.bincount(owner, one.astype(float), minlength=n)
        fixed = (hits - total[:, None] * self.false_positive) / (1 - self.false_positive)
        return np.maximum(fixed, 0), total

    def predict(self, texts: list[str | None]) -> tuple[list[str], np.ndarray]:
        """Language and score of each text; score: the winner's margin over the next as a share of its count."""
        given = [t or "" for t in texts]
        if not given:
            return [], np.empty(0)
        if not self.languages:
            return ["und"] * len(given), np.zeros(len(given))
        counts, total = self.counts(given)
        best = counts.argmax(1)
        top = counts[np.arange(len(given)), best]
        rest = counts.copy()
        rest[np.arange(len(given)), best] = 0
        score = np.where(top > 0, (top - rest.max(1)) / np.maximum(top, 1e-9), 0.0)
        # n-grams are made of letters only, so a text without a letter has none.
        return ["und" if t == 0 else self.languages[b] for t, b in zip(total, best, strict=True)], np.where(total == 0, 0.0, np.clip(score, 0, 1))


def train(sample: list[tuple[str, str]]) -> Model:
    """Model of (language, text) pairs."""
    languages = sorted({lang for lang, _ in sample})
    per = []
    for language in languages:
        texts = [t for lang, t in sample if lang == language]
        token, count = np.empty(0, _U), np.empty(0, np.int64)
        for i in range(0, len(texts), 40):  # bounds the driver's memory
            t, c = np.unique(grams(texts[i : i + 40])[0], return_counts=True)
            token, at = np.unique(np.concatenate((token, t)), return_inverse=True)
            count = np.bincount(at, np.concatenate((count, c)), minlength=len(token)).astype(np.int64)
        per.append((token[count >= MIN_COUNT], count[count >= MIN_COUNT] / max(1, count.sum())))
    filt = np.zeros((-(-len(languages) // 64), SLOTS), _U)
    fp = np.zeros(len(languages))
    if languages:
        every, at = np.unique(np.concatenate([t for t, _ in per]), return_inverse=True)
        highest = np.zeros(len(every))
        np.maximum.at(highest, at, np.concatenate([r for _, r in per]))
        done = 0
        for i, (token, rate) in enumerate(per):
            own = at[done : done + len(token)]
            done += len(token)
            held = token[rate >= SHARE * highest[own]]
            for p in range(PROBES):
                filt[i // 64][_slots(held, p)] |= _U(1 << i % 64)
            fp[i] = np.mean((filt[i // 64] >> _U(i % 64)) & _U(1)) ** PROBES
    return Model(languages, filt, fp)


def training_sample(docs: DataFrame, per_language: int = TRAIN_PER_LANGUAGE, max_chars: int = TRAIN_MAX_CHARS) -> list[tuple[str, str]]:
    """A bounded sample of labelled rows: at most per_language texts of each language, those with the least hash of doc_id.

    Only rows whose crc32 of doc_id leaves a remainder modulo 5 other than 0 and that have a lang
    are learnt from. Texts of over max_chars code points are not chosen. Ties and repeated ids go by
    text.
    """
    known = docs.select("doc_id", "lang", "text").filter("lang is not null and text is not null and crc32(cast(doc_id as string)) % 5 <> 0").filter(F.char_length("text") <= max_chars)
    # A first cut by hash leaves some texts more than asked for, so that the window sorts few rows.
    share = known.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).select("lang", F.least(F.lit(1.0), (per_language + 6 * F.sqrt(F.lit(per_language)) + 20) / F.col("n")).alias("share"))
    key = F.xxhash64("doc_id")
    few = known.join(staged(share, "languages"), "lang").filter(F.shiftrightunsigned(key, 11) <= F.col("share") * 2.0**53)
    place = F.row_number().over(Window.partitionBy("lang").orderBy(key, "doc_id", "text"))
    rows = few.select("lang", "text", place.alias("place")).filter(F.col("place") <= per_language).orderBy("lang", "place").toArrow()
    return list(zip(rows["lang"].to_pylist(), rows["text"].to_pylist(), strict=True))


def _predicting(model):
    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        m = model.value
        for batch in batches:
            texts = batch.column(batch.schema.get_field_index("text")).to_pylist()
            lang, score = [], []
            part: list[str | None] = []
            size = 0
            for t in [*texts, None]:
                part.append(t)
                size += len(t or "")
                if size > 200_000:  # bounds the arrays of one call
                    x, y = m.predict(part)
                    lang += x
                    score.append(y)
                    part, size = [], 0
            x, y = m.predict(part)
            lang, score = (lang + x)[: len(texts)], np.concatenate([*score, y])[: len(texts)]
            keep = [i for i, name in enumerate(batch.schema.names) if name != "text"]
            yield pa.record_batch([*[batch.column(i) for i in keep], pa.array(lang, pa.string()), pa.array(score)], names=[*[batch.schema.names[i] for i in keep], "lang_pred", "score"])

    return run


def identify(docs: DataFrame, model: Model | None = None) -> DataFrame:
    """doc_id, held_out, lang_pred, score for each row of docs, over whole texts.

    lang_pred is `und` and score 0 for null texts and texts without a letter; ties go to the
    language first in alphabetical order. Without labelled rows every text is `und`. Repeated rows
    are predicted alike; other columns are ignored.
    """
    model = model or train(training_sample(docs))
    sent = docs.sparkSession.sparkContext.broadcast(model)  # a filter of fixed size
    return (
        docs.select("doc_id", "text")
        .mapInArrow(thrifty(_predicting(sent)), "doc_id bigint, lang_pred string, score double")
        .select("doc_id", F.expr("coalesce(crc32(cast(doc_id as string)) % 5 = 0, false)").alias("held_out"), "lang_pred", "score")
    )


def keep_recognised(docs: DataFrame, model: Model | None = None, min_score: float = MIN_SCORE) -> DataFrame:
    """The rows of docs in a recognised language, all columns kept: not `und`, score at least min_score.

    Null texts and texts without a letter go; repeated rows are treated alike; ties as in identify.
    """
    model = model or train(training_sample(docs))
    sent = docs.sparkSession.sparkContext.broadcast(model)
    row = F.struct(*[docs[c] for c in docs.columns])
    packed = docs.select(row.alias("row"), F.col("text"))
    kind = packed.schema["row"].dataType.simpleString()
    return packed.mapInArrow(thrifty(_predicting(sent)), f"row {kind}, lang_pred string, score double").filter((F.col("lang_pred") != "und") & (F.col("score") >= min_score)).select("row.*")
