"""Benchmark decontamination by word windows of the items."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import lower_ascii, staged

# Fixed value: a word, with A-Z still in place (they are lower-cased after the split).
WORD = r"[^\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F]+"
WINDOW = 10
#: Windows of the items up to which their texts are broadcast, and the largest set of hashes that travels with the plan.
MAX_BROADCAST_WINDOWS = 200_000
MAX_SET_WORDS = 1 << 18


def words(text: Column) -> Column:
    found = F.regexp_extract_all(F.coalesce(text, F.lit("")), F.lit(WORD), F.lit(0))
    return F.transform(found, lower_ascii)


def _with_hashes(df: DataFrame, window: int) -> DataFrame:
    """Adds h1, h2, h4 ...: at i the hash of the 1, 2, 4 ... words from i on (meaningless near the end)."""
    df = df.withColumn("h1", F.transform("words", lambda w: F.xxhash64(w)))
    size = 1
    while 2 * size <= window:
        df = df.withColumn(f"h{2 * size}", F.expr(f"transform(h{size}, (x, i) -> xxhash64(x, get(h{size}, i + {size})))"))
        size *= 2
    return df


def _span_hash(length: int, at: str, first: str | None = None) -> str:
    """SQL for the hash of `length` words from place `at` on, from the hashes of powers of two.

    first: what stands for the longest power's element at `at`. Where a lambda runs over that array
    it must be the lambda's own variable, or the optimiser may inline the array into the lambda.
    """
    parts, done = [], 0
    for bit in reversed(range(length.bit_length())):
        if length >> bit & 1:
            parts.append(first if first and not done else f"get(h{1 << bit}, {at} + {done})")
            done += 1 << bit
    return f"xxhash64({length}, {', '.join(parts)})"


def _longest(length: int) -> str:
    return f"h{1 << length.bit_length() - 1}"


def _hash_set(windows: DataFrame, n: int) -> list[int]:
    """The set of the windows' hashes as words of 64 bits: at least 64 bits for each of n, up to MAX_SET_WORDS words."""
    size = 1
    while size < min(n, MAX_SET_WORDS):
        size *= 2
    mask = (64 * size - 1) & 0x7FFFFFFF
    bits = windows.select(F.explode(F.expr(f"array(hash & {mask}L, shiftrightunsigned(hash, 32) & {mask}L)")).alias("at"))
    rows = bits.select(F.shiftright("at", 6).alias("w"), F.expr("shiftleft(1L, cast(at & 63 AS int))").alias("b")).groupBy("w").agg(F.bit_or("b").alias("b"))
    held = [0] * size
    for r in rows.collect():
        held[r.w] = r.b
    return held


def _in_set(bits: list[int], hash_sql: str) -> str:
    """SQL: may the hash be in the set? Two probes; the set is one constant of the plan."""
    literal = f"cast(split('{','.join(map(str, bits))}', ',') as array<bigint>)"
    mask = (64 * len(bits) - 1) & 0x7FFFFFFF
    probe = lambda shift: f"(CAST(shiftrightunsigned(q, {shift}) & {mask}L AS INT))"
    bit = lambda shift: f"(shiftrightunsigned(get({literal}, shiftright({probe(shift)}, 6)), {probe(shift)} & 63) & 1L) = 1L"
    return f"exists(array({hash_sql}), q -> {bit(0)} AND {bit(32)})"


def item_windows(items: DataFrame, window: int = WINDOW, id_col: str = "item_id", text_col: str = "text") -> DataFrame:
    """Distinct windows of the items: win, len, hash, item_ids. Items without words have none."""
    base = items.select(F.col(id_col).alias("item_id"), words(F.col(text_col)).alias("words")).filter(F.size("words") > 0)
    hashed = _with_hashes(base, window)
    length = F.least(F.size("words"), F.lit(window))
    hash_of = "CASE len " + " ".join(f"WHEN {n} THEN {_span_hash(n, 'i')}" for n in range(1, window + 1)) + " END"
    return (
        hashed.withColumn("len", length)
        .withColumn("i", F.explode(F.sequence(F.lit(0), F.size("words") - F.col("len"))))
        .select("item_id", "len", F.expr(hash_of).alias("hash"), F.array_join(F.slice("words", F.col("i") + 1, F.col("len")), " ").alias("win"))
        .groupBy("win", "len", "hash")
        .agg(F.collect_set("item_id").alias("item_ids"))
    )


def scan(
    docs: DataFrame,
    items: DataFrame,
    window: int = WINDOW,
    max_broadcast: int = MAX_BROADCAST_WINDOWS,
    carry: bool = False,
) -> DataFrame:
    """Hits of the items' windows in every whole document.

    Returns, for each row of docs, doc_id, n_words, spans (sorted distinct structs of place and
    length in words), n_hit (words inside any of them), item_ids (sorted as strings) and, if asked
    for by carry, the whole row as a struct named row, so that its columns cannot clash. The
    windows' 64-bit hashes are a set of bounded size in the plan; a hit of it is verified by the
    text. The texts are broadcast up to max_broadcast distinct windows; beyond, what the set lets
    through is shuffled. Null text has no words; repeated rows stay; without items nothing is hit.
    """
    row = F.struct(*[docs[c] for c in docs.columns]) if carry else F.lit(None).cast("string")
    windows = staged(item_windows(items, window), "windows")
    n = windows.count()
    small = n <= max_broadcast
    lengths = sorted(r.len for r in windows.select("len").distinct().collect())
    held = _hash_set(windows, n)
    base = _with_hashes(
        docs.select(F.monotonically_increasing_id().alias("uid"), "doc_id", row.alias("row"), words(F.col("text")).alias("words")), max([1, *lengths])
    )
    parts = [
        f"array_compact(transform({_longest(length)}, (x, i) -> CASE WHEN i <= size(words) - {length} AND {_in_set(held, _span_hash(length, 'i', 'x'))} THEN named_struct('place', i, 'len', {length}) END))"
        for length in lengths
    ]
    cand = f"concat({', '.join(parts)})" if parts else "cast(array() as array<struct<place:int,len:int>>)"
    found = base.select("uid", "doc_id", "row", F.size("words").cast("long").alias("n_words"), F.expr(cand).alias("cand"), "words")
    each = found.select("uid", "doc_id", "row", "n_words", F.explode_outer("cand").alias("c"), "words").select(
        "uid", "doc_id", "row", "n_words", "c",
        # A key of its own for each text without a hit, so that these do not meet in one task. No window begins so.
        F.when(F.col("c").isNotNull(), F.array_join(F.slice("words", F.col("c.place") + 1, F.col("c.len")), " ")).otherwise(F.concat(F.lit(" "), F.col("uid").cast("string"))).alias("at_text"),
    )
    texts = windows.select("win", "item_ids")
    joined = each.join(F.broadcast(texts) if small else texts, F.col("at_text") == F.col("win"), "left")
    spans = F.sort_array(F.collect_set(F.when(F.col("item_ids").isNotNull(), F.col("c"))))
    return (
        joined.groupBy("uid", "doc_id", "n_words")
        .agg(F.first("row").alias("row"), spans.alias("spans"), F.array_distinct(F.flatten(F.collect_set("item_ids"))).alias("ids"))
        .select(
            "doc_id", "row", "n_words", "spans",
            F.aggregate(
                "spans",
                F.struct(F.lit(0).alias("end"), F.lit(0).alias("total")),
                lambda a, s: F.struct(
                    F.greatest(a["end"], s["place"] + s["len"]).alias("end"),
                    (a["total"] + F.greatest(F.lit(0), s["place"] + s["len"] - F.greatest(a["end"], s["place"]))).alias("total"),
                ),
                lambda a: a["total"].cast("long"),
            ).alias("n_hit"),
            F.sort_array(F.transform("ids", lambda x: x.cast("string"))).alias("item_ids"),
        )
    )


def report(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """One row for each document: counts, a digest of the items that occur, and whether any does."""
    return scan(docs, items, **options).select(
        "doc_id", "n_words", "n_hit",
        F.size("item_ids").cast("long").alias("n_items"),
        F.sha2(F.array_join("item_ids", ","), 256).alias("items_sha256"),
        (F.col("n_hit") > 0).alias("contaminated"),
    )


def drop_documents(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """The rows of docs in which no window of an item occurs, with all their columns.

    Null and empty texts stay; repeated rows are treated alike.
    """
    return scan(docs, items, carry=True, **options).filter("n_hit = 0").select("row.*")


def strip_spans(docs: DataFrame, items: DataFrame, **options) -> DataFrame:
    """All rows of docs; in text, hit words go together with what separates them from the next word.

    Null texts stay null; repeated rows are treated alike; overlapping hits go once.
    """
    marked = scan(docs, items, carry=True, **options)
    text = F.when(F.col("n_hit") > 0, F.col("row.text"))  # only texts with hits are taken apart
    parts = marked.select(
        "row", "spans", "n_hit",
        F.regexp_extract_all(text, F.lit(WORD), F.lit(0)).alias("found"),
        F.split(text, WORD, -1).alias("between"),
    )
    cut = """concat(between[0], array_join(transform(found,
        (w, i) -> CASE WHEN exists(spans, s -> s.place <= i AND i < s.place + s.len) THEN '' ELSE concat(w, between[i + 1]) END), ''))"""
    cleaned = parts.withColumn("cut", F.expr(cut))
    return cleaned.select(
        *[(F.when(F.col("n_hit") > 0, F.col("cut")).otherwise(F.col("row.text")) if c == "text" else F.col(f"row.`{c}`")).alias(c) for c in docs.columns]
    )
