"""Line deduplication by a fixed-depth tree of line templates."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import staged

DEPTH = 3
SIMILARITY = 0.7
MIN_DOCS = 20
#: A line of so many words does not recur by chance: fewer texts that hold it are enough.
LONG_WORDS = 3
LONG_DOCS = 5
FIELD = "<*>"


def generalised(line: Column) -> Column:
    """The line with every token that holds a digit replaced by a field mark, white space squeezed."""
    wide = line.contains("  ") | line.contains("\t") | line.contains("\r") | line.contains("\f")
    squeezed = F.trim(F.when(wide, F.regexp_replace(line, r"[ \t\r\f]+", " ")).otherwise(line))
    return F.when(squeezed.rlike("[0-9]"), F.regexp_replace(squeezed, r"(?<![^ ])[^ 0-9]*+[0-9][^ ]*+", FIELD)).otherwise(squeezed)


def _lines(text: Column) -> Column:
    return F.split(F.coalesce(text, F.lit("")), "\n")


def _tokens(line: Column) -> Column:
    return F.char_length(line) - F.char_length(F.replace(line, F.lit(" "), F.lit(""))) + 1


def _leaf(line: Column, depth: int) -> Column:
    """Path in the tree: the number of tokens, then the leading tokens."""
    return F.xxhash64(_tokens(line), F.substring_index(line, " ", depth))


def recurring_lines(docs: DataFrame, min_docs: int = MIN_DOCS, depth: int = DEPTH, similarity: float = SIMILARITY, long_words: int = LONG_WORDS, long_docs: int = LONG_DOCS) -> DataFrame:
    """line_hash: hashes of generalised lines that belong to a template found in min_docs different texts.

    The tree deals lines by their token count and their first tokens. A leaf that too few lines
    reach is cut off at once. The others are split into templates; a line belongs to each whose
    constants it meets in at least `similarity` of all places. A line which recurs by itself is a
    template without a leaf's help, and one of long_words words is so from long_docs texts on. Exact copies of a text count once.
    """
    # Lines are exploded before they are worked on: what feeds an explode is computed twice.
    texts = docs.select(F.xxhash64("text").alias("doc"), F.explode(_lines(F.col("text"))).alias("raw")).select("doc", generalised(F.col("raw")).alias("line"))
    each = texts.select("doc", F.xxhash64("line").alias("line_hash"), F.when(F.col("line") != "", _leaf(F.col("line"), depth)).alias("leaf"), (_tokens(F.col("line")) >= long_words).alias("long")).filter("leaf is not null")
    # A row for each line and text; exact copies of texts are counted once.
    counted = each.distinct().groupBy("leaf", "line_hash", "long").agg(F.count(F.lit(1)).alias("docs"))
    recurs = (F.col("docs") >= min_docs) | (F.col("long") & (F.col("docs") >= long_docs))
    # A line that recurs alone, or sits in a leaf that enough lines reach, is all that goes on.
    leaves = counted.groupBy("leaf").agg(F.sum("docs").alias("leaf_docs"), F.count(F.lit(1)).alias("kinds"), F.bool_or(recurs).alias("any")).filter((F.col("leaf_docs") >= min_docs) | F.col("any"))
    near = staged(counted.join(leaves, "leaf"), "line-leaves")
    alone = near.filter(recurs).select("line_hash")
    mixed = near.filter((F.col("kinds") > 1) & (F.col("leaf_docs") >= min_docs)).select("leaf", "line_hash")
    # Which texts hold the lines is needed to count texts of a template, not lines.
    held = staged(texts.select("doc", "line", F.xxhash64("line").alias("line_hash")).join(mixed, "line_hash").select("doc", "leaf", "line_hash", "line"), "line-holders")
    sure = near.filter(F.col("docs") >= min_docs).select("line_hash")
    spread, founders = _founders(held.dropDuplicates(["line_hash"]).select("leaf", "line_hash", F.split("line", " ").alias("tokens")), similarity)
    found = staged(_of_enough_texts(founders, "template", held, sure, min_docs), "line-templates")
    return alone.union(found.select("line_hash")).union(_joining(spread, found, similarity)).distinct()


def _must(similarity: float) -> Column:
    """Places of a line that have to agree."""
    return F.ceil(similarity * F.col("n") - 1e-9).cast("int")


def _founders(lines: DataFrame, similarity: float) -> tuple[DataFrame, DataFrame]:
    """The places of the lines, and template, line_hash: what each line founds.

    A line's key is as many of its places as must agree, those first whose tokens most lines of the
    leaf share: the words of a template are more frequent than what fills its fields. Lines of one
    key found a template.
    """
    spread = lines.select("leaf", "line_hash", F.size("tokens").alias("n"), F.posexplode("tokens").alias("place", "token")).withColumn("token", F.xxhash64("token"))
    spread = staged(spread, "line-places")
    shared = spread.groupBy("leaf", "place", "token").agg(F.count(F.lit(1)).alias("c")).filter("c > 1")
    ranked = spread.join(shared, ["leaf", "place", "token"], "left").select("leaf", "line_hash", "n", F.struct((-F.coalesce("c", F.lit(1))).alias("c"), "place", "token").alias("t"))
    keyed = ranked.groupBy("leaf", "line_hash", "n").agg(F.array_sort(F.collect_list("t")).alias("t"))
    kept = F.transform(F.slice("t", F.lit(1), _must(similarity)), lambda t: F.struct(t["place"].alias("place"), t["token"].alias("token")))
    return spread, staged(keyed.select("line_hash", F.xxhash64("leaf", F.array_sort(kept)).alias("template")), "line-founders")


def _joining(spread: DataFrame, found: DataFrame, similarity: float) -> DataFrame:
    """line_hash of lines that agree with a template which others founded.

    A template's constants are the tokens that nine tenths of its founders share. Templates of the
    same constants are one, and so are lines that hold the same constants of their leaf. The constants
    of a leaf are put in one order, those of few templates first. Where a line with c of them agrees
    with a template of d in m places, one of the line's c - m + 1 first is among the template's
    d - m + 1 first, so these alone decide which of them are held against each other.
    """
    kinds = found.groupBy("template").agg(F.count(F.lit(1)).alias("kinds"))
    constant = (
        spread.join(found, "line_hash")
        .groupBy("template", "leaf", "n", "place", "token")
        .agg(F.count(F.lit(1)).alias("same"))
        .join(kinds, "template")
        .filter(F.col("same") >= 0.9 * F.col("kinds"))
    )
    at = ["leaf", "place", "token"]

    def sets(rows: DataFrame, key: str, name: str) -> DataFrame:
        """leaf, n, t and a hash of each set t of constants; what has the same set is one for the search."""
        own = rows.groupBy(key, "leaf", "n").agg(F.sort_array(F.collect_list(F.struct("place", "token"))).alias("t"))
        return own.filter(F.size("t") >= _must(similarity)).withColumn(name, F.xxhash64("leaf", "t"))

    def first(rows: DataFrame, key: str) -> DataFrame:
        """The first constants of each set, one more than may disagree."""
        own = Window.partitionBy(key)
        each = rows.select(key, "leaf", "n", F.explode("t").alias("e")).select(key, "leaf", "n", "e.place", "e.token").join(common, at)
        each = each.withColumns({"p": F.row_number().over(own.orderBy("templates", "place", "token")), "c": F.count(F.lit(1)).over(own)})
        return each.filter(F.col("p") <= F.col("c") - _must(similarity) + 1).select(key, *at)

    wanted = staged(sets(constant, "template", "wanted").dropDuplicates(["wanted"]).select("wanted", "leaf", "n", "t"), "line-constants")
    common = wanted.select("leaf", F.explode("t").alias("e")).groupBy("leaf", F.col("e.place").alias("place"), F.col("e.token").alias("token")).agg(F.count(F.lit(1)).alias("templates"))
    others = spread.join(found, "line_hash", "left_anti").join(common, at, "left_semi")
    lines = staged(sets(others, "line_hash", "have").select("line_hash", "have", "leaf", "n", "t"), "line-sets")
    have = lines.dropDuplicates(["have"]).select("have", "leaf", "n", "t")
    asked = first(have, "have").join(first(wanted, "wanted"), at).select("have", "wanted").distinct()
    both = asked.join(have.select("have", "n", "t"), "have").join(wanted.select("wanted", F.col("t").alias("w")), "wanted")
    agreed = both.filter(F.size(F.array_intersect("t", "w")) >= _must(similarity)).select("have")
    return lines.join(agreed, "have", "left_semi").select("line_hash")


def _of_enough_texts(members: DataFrame, template: str, held: DataFrame, sure: DataFrame, min_docs: int) -> DataFrame:
    """The members of templates that min_docs different texts hold.

    A member that recurs by itself (in sure) decides for its template: only rare lines are counted.
    """
    decided = members.join(sure, "line_hash", "left_semi").select(template)
    rare = members.join(sure, "line_hash", "left_anti").join(held.select("line_hash", "doc"), "line_hash").select(template, "doc").distinct()
    enough = rare.groupBy(template).agg(F.count(F.lit(1)).alias("texts")).filter(F.col("texts") >= min_docs).select(template)
    return members.join(decided.union(enough).distinct(), template, "left_semi").select(template, "line_hash")


def drop_recurring_lines(docs: DataFrame, min_docs: int = MIN_DOCS, depth: int = DEPTH, similarity: float = SIMILARITY, with_counts: bool = False, long_words: int = LONG_WORDS, long_docs: int = LONG_DOCS) -> DataFrame:
    """docs with the lines of recurring templates dropped from text, n_chars made to match.

    All rows and columns stay; where every line goes the text is empty. Null texts stay null.
    Empty lines are never dropped. Repeated rows are treated alike. with_counts adds n_lines and
    n_dropped.
    """
    recurring = recurring_lines(docs, min_docs, depth, similarity, long_words, long_docs)
    row = F.struct(*[docs[c] for c in docs.columns])
    # What is dropped follows from the text, so id and text's hash are key enough for repeated ids.
    key = [F.coalesce("doc_id", F.lit(-(2**63))).alias("id_key"), F.xxhash64("text").alias("text_key")]
    rows = docs.select(*key, row.alias("row"))
    hit = (
        docs.select(*key, F.posexplode(_lines(F.col("text"))).alias("place", "line"))
        .select("id_key", "text_key", "place", F.xxhash64(generalised(F.col("line"))).alias("line_hash"))
        .join(recurring, "line_hash", "left_semi")
        .groupBy("id_key", "text_key")
        .agg(F.collect_set("place").alias("gone"))
    )
    joined = rows.join(hit, ["id_key", "text_key"], "left").select("row", F.coalesce("gone", F.array().cast("array<int>")).alias("gone"))
    text = F.when(
        F.size("gone") > 0,
        F.array_join(F.filter(_lines(F.col("row.text")), lambda x, i: ~F.array_contains(F.col("gone"), i)), "\n"),
    ).otherwise(F.col("row.text"))
    out = joined.withColumn("text", text)
    columns = [F.col("text") if c == "text" else F.char_length("text").cast("long").alias(c) if c == "n_chars" else F.col(f"row.`{c}`").alias(c) for c in docs.columns]
    if with_counts:
        n = F.when(F.col("row.text").isNull(), 0).otherwise(F.size(_lines(F.col("row.text"))))
        columns += [n.cast("long").alias("n_lines"), F.size("gone").cast("long").alias("n_dropped")]
    return out.select(*columns)
