"""Document fingerprints by winnowing hashes of word k-grams."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

K = 3
W = 4
#: Rows of a block whose successors are found together, and the most blocks.
BLOCK_ROWS = 4096
MAX_BLOCKS = 200_000


def _entries(df: DataFrame, text_col: str, out: str, k: int, w: int) -> DataFrame:
    """Adds `out`: the selected entries, structs of hash and place, in order of place; helper columns are dropped again.

    A gram's hash comes from the hashes of its k words, so that each word is hashed once. Of every w
    consecutive grams the one with the least hash is selected, of equal ones the rightmost.
    """
    t, h, g, p = (f"{out}_{x}" for x in "thgp")
    df = df.withColumn(t, F.array_remove(F.split(F.coalesce(F.col(text_col), F.lit("")), r"\s+"), ""))
    df = df.withColumn(h, F.transform(t, lambda x: F.xxhash64(x)))
    n = F.size(h)
    grams = F.greatest(n - (k - 1), F.least(n, F.lit(1)))
    df = df.withColumn(g, F.slice(F.transform(h, lambda x, i: F.xxhash64(x, *[F.get(F.col(h), i + j) for j in range(1, k)])), F.lit(1), grams))
    m = F.size(g)
    windows = F.greatest(m - (w - 1), F.least(m, F.lit(1)))

    def chosen(x: Column, i: Column) -> Column:
        """Place of the least hash of the window from i on; past the end there is null, which is never least."""
        seen, at = x, i
        for j in range(1, w):
            y = F.get(F.col(g), i + j)
            at, seen = F.when(y <= seen, i + j).otherwise(at), F.least(seen, y)
        return at

    df = df.withColumn(p, F.array_distinct(F.slice(F.transform(g, chosen), F.lit(1), windows)))
    entries = F.transform(p, lambda i: F.struct(F.get(F.col(g), i).alias("hash"), i.alias("place")))
    # Named outside the lambda too, so that the optimiser does not inline it there.
    return df.withColumn(out, F.when(F.size(g) >= 0, entries)).drop(t, h, g, p)


def hashes(entries: Column) -> Column:
    return F.array_distinct(F.transform(entries, lambda x: x["hash"]))


def likeness(a: Column, b: Column) -> Column:
    """Shared share of two arrays of distinct hashes (Jaccard); two empty ones are alike."""
    both = F.size(F.array_intersect(a, b))
    union = F.size(a) + F.size(b) - both
    return F.when(union == 0, F.lit(1.0)).otherwise(both / F.greatest(union, F.lit(1)))


def as_text(entries: Column) -> Column:
    return F.array_join(F.transform(entries, lambda x: F.concat(F.lower(F.hex(x["hash"])), F.lit("@"), x["place"].cast("string"))), " ")


def fingerprint(docs: DataFrame, k: int = K, w: int = W, text_col: str = "text", out: str = "fingerprint") -> DataFrame:
    """docs with an array of (hash, place) structs: the least of every w consecutive k-gram hashes.

    Words are runs without white space, hashed by k consecutive words. Any run of w + k - 1 words
    that two texts share yields a shared hash. A text with fewer than k words has one gram, null
    and empty texts have none. Equal texts have equal fingerprints.
    """
    return _entries(docs, text_col, out, k, w)


def _cuts(docs: DataFrame) -> list[int]:
    """Upper ends of blocks of doc_ids, about BLOCK_ROWS rows each; at most MAX_BLOCKS numbers."""
    n = docs.count()
    blocks = min(max(1, n // BLOCK_ROWS), MAX_BLOCKS)
    if blocks == 1:
        return []
    shares = [i / blocks for i in range(1, blocks)]
    found = docs.agg(F.percentile_approx("doc_id", shares, max(10_000, 20 * blocks)).alias("p")).head().p
    return sorted(set(found or []))


def compare_with_next(docs: DataFrame, k: int = K, w: int = W) -> DataFrame:
    """Fingerprints of each text, of its edited text, and their likeness.

    The edited text keeps the first half of the code points (the larger one) and goes on with as
    many of the next document's first as were cut. The next document is the one with the next
    smaller doc_id, after the last one the first; equal ids go by text. Null ids come last; null
    texts count as empty. Ids are dealt into blocks of neighbours; the first row of each block is
    also sent to the block before it, so that no task sees more than a block.
    """
    docs = docs.select("doc_id", F.coalesce("text", F.lit("")).alias("text"))
    cuts = _cuts(docs)
    span = 1
    while span <= len(cuts):
        span *= 2
    steps = [span >> i for i in range(span.bit_length())]
    bounds = f"cast(split('{','.join(map(str, cuts))}', ',') as array<bigint>)" if cuts else "cast(array() as array<bigint>)"
    # Binary search: how many cuts lie below the id. Null ids fall into the lowest block.
    block = f"aggregate(array({', '.join(map(str, steps))}), 0, (a, s) -> CASE WHEN a + s <= {len(cuts)} AND element_at({bounds}, a + s) < doc_id THEN a + s ELSE a END)" if cuts else "0"
    ids = docs.select("doc_id", F.expr(block).alias("block"))
    tops = {r.block: r.top for r in ids.groupBy("block").agg(F.max("doc_id").alias("top")).collect()}
    order = sorted(tops, reverse=True)
    # The block before, in order of descending ids; the first block's top follows the last block.
    lead = [(tops[b], order[i - 1]) for i, b in enumerate(order)]
    heads = docs.sparkSession.createDataFrame(lead or [(None, None)], "top bigint, `to` int")
    dealt = (
        docs.withColumn("block", F.expr(block))
        .join(F.broadcast(heads), F.col("doc_id").eqNullSafe(F.col("top")), "left")
        .select(
            "doc_id",
            "text",
            F.explode(
                F.when(F.col("to").isNull(), F.array(F.struct(F.col("block"), F.lit(False).alias("guest")))).otherwise(
                    F.array(F.struct(F.col("block"), F.lit(False).alias("guest")), F.struct(F.col("to").alias("block"), F.lit(True).alias("guest")))
                )
            ).alias("d"),
        )
        .select("doc_id", "text", "d.block", "d.guest")
        .repartition("block")
    )
    own = _entries(dealt, "text", "own", k, w)
    following = Window.partitionBy("block").orderBy("guest", F.col("doc_id").desc_nulls_last(), "text")
    paired = (
        own.withColumn("following", F.lead(F.struct("text", "own")).over(following))
        .filter("NOT guest")
        # A table of one row follows itself.
        .select("doc_id", "text", "own", F.char_length("text").cast("long").alias("n_chars"), F.coalesce("following.text", "text").alias("next_text"), F.coalesce("following.own", "own").alias("next_own"))
    )
    half = F.floor(F.col("n_chars") / 2).cast("int")
    edited = paired.withColumn("edited", F.concat(F.left("text", F.col("n_chars").cast("int") - half), F.left("next_text", half))).drop("text", "next_text")
    both = _entries(edited.withColumn("edited_sha256", F.sha2("edited", 256)), "edited", "changed", k, w)
    sets = both.select(
        "doc_id", "n_chars", "edited_sha256", "own", "changed",
        hashes(F.col("own")).alias("a"), hashes(F.col("changed")).alias("b"), hashes(F.col("next_own")).alias("c"),
    )
    return sets.select(
        "doc_id", "n_chars", "edited_sha256",
        as_text(F.col("own")).alias("fingerprint"), as_text(F.col("changed")).alias("edited_fingerprint"),
        likeness(F.col("a"), F.col("b")).alias("near_edited"), likeness(F.col("a"), F.col("c")).alias("near_next"),
    )
