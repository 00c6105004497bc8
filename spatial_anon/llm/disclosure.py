"""Personal data: fixed kinds by pattern, and terms that disclose them by co-occurrence."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import staged

# Kinds in their order of listing. Runs are possessive and start at the edge of a
# run, which finds the same leftmost matches in linear time and constant stack.
KINDS = ("email", "ip", "card", "phone")
PATTERNS = {
    "email": r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": r"(?<![0-9])[0-9]++\.[0-9]++\.[0-9]++\.[0-9]++",
    "card": r"[0-9](?:[\x20-]?[0-9])++",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]",
}
#: Kind of the protected entities that a caller names besides.
ENTITY = "entity"
#: A term is flagged where it gives so much of a value's information away.
THRESHOLD = 0.9
TERM = r"\p{L}{3,}+"
#: Names of entities that travel with the plan at most.
MAX_ENTITIES = 1000


def _valid(kind: str, x: Column) -> Column:
    if kind == "ip":
        # Leading zeros do not count; what is longer than three digits is over 255.
        return F.forall(F.split(x, r"\."), lambda p: F.regexp_extract(p, "^0*([0-9]{0,4})", 1).try_cast("int").isNull() | (F.regexp_extract(p, "^0*([0-9]{0,4})", 1).try_cast("int") <= 255))
    digits = F.regexp_replace(x, "[^0-9]", "")
    n = F.char_length(digits)
    if kind == "card":
        return n.between(12, 19) & F.call_function("luhn_check", digits)
    if kind == "phone":
        return n.between(9, 15)
    return F.lit(True)


def _starts(df: DataFrame, found: str, between: str, out: str) -> DataFrame:
    """Adds `out`: start of each match, from the pieces between matches.

    Prefix sums in two levels, so that n matches cost about n * sqrt(n) and not n * n.
    """
    adv, cs, cp = f"{out}_adv", f"{out}_cs", f"{out}_cp"
    df = df.withColumn(adv, F.transform(found, lambda x, i: F.char_length(F.get(F.col(between), i)) + F.char_length(x)))
    n = F.size(adv)
    c = F.greatest(F.lit(1), F.ceil(F.sqrt(n)).cast("int"))
    add = lambda a, x: a + x
    df = df.withColumn(cs, F.transform(F.sequence(F.lit(0), F.greatest(F.lit(0), ((n - 1) / c).cast("int"))), lambda k: F.aggregate(F.slice(adv, k * c + 1, c), F.lit(0), add)))
    df = df.withColumn(cp, F.transform(cs, lambda x, k: F.aggregate(F.slice(cs, F.lit(1), k), F.lit(0), add)))
    at = lambda i: (i / c).cast("int")
    df = df.withColumn(
        out,
        # Named outside the lambda too, so that the optimiser does not inline it there.
        F.when(
            F.size(cp) >= 0,
            F.transform(
                adv,
                lambda x, i: F.get(F.col(cp), at(i)) + F.aggregate(F.slice(F.col(adv), at(i) * c + 1, F.pmod(i, c)), F.lit(0), add) + F.char_length(F.get(F.col(between), i)),
            ),
        ),
    )
    return df.drop(adv, cs, cp)


def _check(kind: str):
    return lambda x: _valid(kind, x)


def _span(k: int, kind: str, start: str):
    def of(x: Column, i: Column) -> Column:
        at = F.get(F.col(start), i)
        return F.when(_valid(kind, x), F.struct(at.alias("start"), F.lit(k).alias("kind"), (at + F.char_length(x)).alias("end"), x.alias("value")))

    return of


def _patterns(entities: tuple[str, ...]) -> dict[str, str]:
    if len(entities) > MAX_ENTITIES:
        raise ValueError(f"more than {MAX_ENTITIES} entities")
    quoted = [r"\Q" + e.replace(r"\E", r"\E\\E\Q") + r"\E" for e in sorted(set(entities) - {""}, key=lambda e: (-len(e), e))]
    return PATTERNS | ({ENTITY: rf"(?<![\p{{L}}\p{{N}}])(?:{'|'.join(quoted)})(?![\p{{L}}\p{{N}}])"} if quoted else {})


def base_spans(docs: DataFrame, entities: tuple[str, ...] = ()) -> DataFrame:
    """docs with spans: sorted structs of start, kind (its place in KINDS; after them the entities), end and value.

    Offsets count code points, end exclusive. Matches are leftmost and non-overlapping for each
    kind; those that fail the kind's check are dropped and not retried. entities are whole words
    or phrases, matched as they are written. Null texts count as empty; repeated rows are alike.
    """
    df = docs.withColumn("_text", F.coalesce(F.col("text"), F.lit("")))
    none = F.array().cast("array<string>")
    parts = []
    for k, (kind, pattern) in enumerate(_patterns(entities).items()):
        found, between, start = f"_{kind}_m", f"_{kind}_s", f"_{kind}_p"
        needed = {"email": "@", "phone": "+"}.get(kind)
        every = F.regexp_extract_all(F.col("_text"), F.lit(pattern), F.lit(0))
        df = df.withColumn(found, F.when(F.col("_text").contains(needed), every).otherwise(none) if needed else every)
        df = df.withColumn(found, F.when(F.exists(found, _check(kind)), F.col(found)).otherwise(none))
        df = df.withColumn(between, F.when(F.size(found) > 0, F.split(F.col("_text"), pattern, -1)))
        df = _starts(df, found, between, start)
        parts.append(F.filter(F.transform(found, _span(k, kind, start)), lambda s: s.isNotNull()))
    helpers = [c for c in df.columns if c not in docs.columns]
    return df.withColumn("spans", F.array_sort(F.concat(*parts))).drop(*[c for c in helpers if c != "spans"])


def _named(spans: Column) -> Column:
    return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")


def _terms(text: Column) -> Column:
    """Distinct words of a text, lower-cased."""
    return F.array_distinct(F.regexp_extract_all(F.lower(text), F.lit(TERM), F.lit(0)))


#: Words of 64 bits in the filter of copied texts that travels with the plan.
FILTER_WORDS = 1 << 14


def _only(df: DataFrame, key: str, keys: DataFrame) -> DataFrame:
    """Rows of df whose key may be among keys, by a bit filter of fixed size: fewer rows for the join that follows."""
    at = lambda: F.pmod(F.xxhash64(key), F.lit(64 * FILTER_WORDS))
    rows = keys.select(F.floor(at() / 64).alias("w"), F.expr(f"shiftleft(1L, cast(pmod(xxhash64({key}), 64) AS int))").alias("b")).groupBy("w").agg(F.bit_or("b").alias("b")).collect()
    words = [0] * FILTER_WORDS
    for r in rows:
        words[r.w] = r.b
    literal = f"cast(split('{','.join(map(str, words))}', ',') as array<bigint>)"
    place = f"cast(pmod(xxhash64({key}), {64 * FILTER_WORDS}) AS int)"
    return df.filter(F.expr(f"(shiftrightunsigned(get({literal}, shiftright({place}, 6)), {place} & 63) & 1L) = 1L"))


def _term_counts(texts: DataFrame) -> tuple[DataFrame, int]:
    """term_key, c_t: different texts that hold a term; and the number of different texts.

    All rows are counted, and then for each text that has copies what the copies added is taken off:
    only these texts are brought together.
    """
    copied = staged(texts.groupBy("text_key").agg(F.count(F.lit(1)).alias("copies")).filter("copies > 1"), "copies")
    more = copied.agg(F.coalesce(F.sum(F.col("copies") - 1), F.lit(0)).alias("more")).head().more
    n = texts.count() - more
    key = F.xxhash64("term").alias("term_key")
    every = texts.select(F.explode(_terms(F.col("text"))).alias("term")).groupBy(key).agg(F.count(F.lit(1)).alias("c"))
    if not more:
        return every.withColumnRenamed("c", "c_t"), n
    one = _only(texts, "text_key", copied).dropDuplicates(["text_key"]).join(copied, "text_key")
    off = one.select("copies", F.explode(_terms(F.col("text"))).alias("term")).groupBy(key).agg(F.sum(1 - F.col("copies")).alias("c"))
    return every.union(off).groupBy("term_key").agg(F.sum("c").alias("c_t")), n


def disclosing_terms(found: DataFrame, texts: DataFrame, threshold: float = THRESHOLD) -> DataFrame | None:
    """text_key, term_key: in each text with protected values the terms (hashed) that reveal one of them.

    found: text_key, spans, terms (distinct words of a text with values, those inside e-mail
    addresses left out); texts: text_key of all rows, and their text. All counts are of different
    texts, so that copies do not add up: N of all, c(v) of those that hold the value, c(t) of those
    that hold the term, c(v,t) of those that hold both. Disclosure is the pointwise mutual
    information of value and term over the information of the value:
    log(N c(v,t) / (c(v) c(t))) / log(N / c(v)); 1 means that the term gives the value away. Words
    of the language stand in many texts without the value, so that they score low.

    c(v,t) lies between 1 and c(v), which decides for most terms: up to (N / c(v)) ** (1 - threshold)
    texts a term is flagged in any case, beyond c(v) ** threshold * N ** (1 - threshold) in none.
    Texts with both are counted only between these bounds. None if there is no value.
    """
    held = found.filter(F.size("spans") > 0).select("text_key", "spans.value", "terms").dropDuplicates(["text_key"])
    values = held.select("text_key", F.explode(F.array_distinct("value")).alias("value"))
    counted = values.groupBy("value").agg(F.count(F.lit(1)).alias("c_v"))
    most = counted.agg(F.max("c_v").alias("most")).head().most
    if not most:
        return None
    counts, n = _term_counts(texts)
    total = F.greatest(F.lit(float(n)), F.col("c_v") + 1.0)
    sure, possible = F.pow(total / F.col("c_v"), 1 - threshold), F.pow(F.col("c_v"), F.lit(threshold)) * F.pow(total, 1 - threshold)
    slack = 1e-9
    rare = staged(counts.filter(F.col("c_t") <= float(most) ** threshold * max(float(n), most + 1.0) ** (1 - threshold) * (1 + slack)), "rare-terms")
    valued = staged(values.join(counted, "value").select("text_key", "value", "c_v", sure.alias("sure"), possible.alias("possible")), "values")
    beside = staged(held.select("text_key", F.explode(F.transform("terms", lambda t: F.xxhash64(t))).alias("term_key")).join(rare, "term_key"), "beside")
    limits = valued.groupBy("text_key").agg(F.max("sure").alias("sure"), F.max("possible").alias("possible"))
    limited = beside.join(limits, "text_key")
    at_once = limited.filter(F.col("c_t") <= F.col("sure") * (1 + slack)).select("text_key", "term_key")
    asked = limited.filter((F.col("c_t") > F.col("sure") * (1 + slack)) & (F.col("c_t") <= F.col("possible") * (1 + slack))).select("text_key", "term_key", "c_t")
    pairs = asked.join(valued.filter("c_v > 1").select("text_key", "value", "c_v", F.col("possible").alias("p")), "text_key").filter(F.col("c_t") <= F.col("p") * (1 + slack))
    score = F.log(total * F.col("c_vt") / (F.col("c_v") * F.col("c_t"))) / F.log(total / F.col("c_v"))
    scored = pairs.groupBy("value", "term_key", "c_v", "c_t").agg(F.count(F.lit(1)).alias("c_vt")).filter(score >= threshold - slack).select("value", "term_key")
    told = pairs.select("text_key", "value", "term_key").join(scored, ["value", "term_key"], "left_semi").select("text_key", "term_key")
    return at_once.union(told).distinct()


def find(docs: DataFrame, threshold: float = THRESHOLD, entities: tuple[str, ...] = ()) -> DataFrame:
    """doc_id, text_key, base, terms for each row of docs: spans as structs of kind, start, end.

    base are the spans of the fixed kinds and of the given entities; terms are the whole words, in
    texts that hold one of these, which disclose it. Null texts count as empty; repeated rows are
    treated alike, and copies of a text too.
    """
    keyed = docs.select("doc_id", "text", F.md5(F.coalesce("text", F.lit(""))).alias("text_key"))
    outside = F.regexp_replace("text", PATTERNS["email"], " ")
    any_ = F.size("spans") > 0
    marked = base_spans(keyed, entities).withColumn("terms", F.when(any_, F.array_except(_terms(outside), F.transform("spans", lambda s: F.lower(s["value"]))))).withColumn("text", F.when(any_, F.col("text")))
    # Texts with values are kept with their spans: few, so that the others are not dealt out for them.
    found = staged(marked.select("doc_id", "text_key", "spans", "terms", "text"), "spans")
    kinds = F.array(*[F.lit(k) for k in (*KINDS, ENTITY)])
    base = F.transform("spans", lambda s: F.struct(F.get(kinds, s["kind"]).alias("kind"), s["start"].alias("start"), s["end"].alias("end")))
    none = F.array().cast("array<struct<kind:string,start:int,end:int>>")
    flagged = disclosing_terms(found, keyed.select("text_key", "text").filter("text is not null"), threshold)
    if flagged is None:
        return found.select("doc_id", "text_key", base.alias("base"), none.alias("terms"))
    # Hashes of a text's terms, sorted for a binary search, and its steps.
    wanted = flagged.groupBy("text_key").agg(F.sort_array(F.collect_set("term_key")).alias("wanted"))
    wanted = staged(wanted.withColumn("steps", F.transform(F.sequence(F.floor(F.log2(F.size("wanted"))).cast("int"), F.lit(0), F.lit(-1)), lambda b: F.call_function("shiftleft", F.lit(1), b))), "wanted")
    # One copy of each text; an address is passed over as a whole.
    piece = PATTERNS["email"].replace(r"\G|", "") + r"|\p{L}++"
    hit = found.filter(any_).select("text_key", "text").dropDuplicates(["text_key"]).join(wanted, "text_key")
    hit = hit.withColumn("found", F.regexp_extract_all("text", F.lit(piece), F.lit(0))).withColumn("between", F.split("text", piece, -1))
    below = "aggregate(steps, 0, (a, s) -> CASE WHEN a + s <= size(wanted) AND element_at(wanted, a + s) <= h THEN a + s ELSE a END)"
    within = f"exists(array(xxhash64(lower(w))), h -> exists(array({below}), p -> p > 0 AND element_at(wanted, p) = h))"
    at = _starts(hit, "found", "between", "at").select(
        "text_key", F.expr(f"array_compact(transform(found, (w, i) -> CASE WHEN {within} THEN named_struct('kind', 'term', 'start', at[i], 'end', at[i] + char_length(w)) END))").alias("terms")
    )
    spans = staged(at, "term-spans")
    return found.drop("terms", "text").join(spans, "text_key", "left").select("doc_id", "text_key", base.alias("base"), F.coalesce("terms", none).alias("terms"))


def _is(kind: str):
    return lambda s: s["kind"] == kind


def report(docs: DataFrame, **options) -> DataFrame:
    """One row for each document: counts by kind, a digest of the base spans, all spans as text, the number of terms.

    Null texts count as empty and have none; repeated rows are treated alike; other columns are ignored.
    """
    every = find(docs, **options)
    kinds = F.array(*[F.lit(k) for k in (*KINDS, ENTITY, "term")])
    ordered = F.array_sort(F.transform(F.concat("base", "terms"), lambda s: F.struct(s["start"].alias("start"), F.array_position(kinds, s["kind"]).alias("place"), s["kind"].alias("kind"), s["end"].alias("end"))))
    fixed = F.filter("base", lambda s: s["kind"] != ENTITY)
    return every.select(
        "doc_id",
        *[F.size(F.filter("base", _is(k))).cast("long").alias(f"n_{k}") for k in KINDS],
        F.sha2(_named(fixed), 256).alias("base_sha256"),
        _named(ordered).alias("spans"),
        F.size("terms").cast("long").alias("n_terms"),
    )


def sanitise(docs: DataFrame, remove_terms: bool = False, **options) -> DataFrame:
    """docs with text in which base spans are generalised to their kind and disclosing terms to <term>, or removed.

    All rows and columns stay; null texts stay null; of overlapping spans the first is replaced.
    Repeated rows are treated alike. Copies of a text are rewritten once.
    """
    found = find(docs, **options)
    key = F.md5(F.coalesce("text", F.lit(""))).alias("text_key")
    cuts = F.array_sort(F.transform(F.concat("base", "terms"), lambda s: F.struct(s["start"].alias("start"), (-s["end"]).alias("back"), s["kind"].alias("kind"))))
    cut = found.filter((F.size("base") > 0) | (F.size("terms") > 0)).dropDuplicates(["text_key"]).select("text_key", cuts.alias("cuts"))
    row = F.struct(*[docs[c] for c in docs.columns])
    joined = docs.select(key, row.alias("row")).join(staged(cut, "cuts"), "text_key", "left")
    label = lambda k: F.when((k == "term") & F.lit(remove_terms), F.lit("")).otherwise(F.concat(F.lit("<"), k, F.lit(">")))
    # Pieces are joined once at the end, so that a text is not copied for each span.
    built = F.aggregate(
        "cuts",
        F.struct(F.array().cast("array<string>").alias("parts"), F.lit(0).alias("at")),
        lambda a, s: F.when(s["start"] < a["at"], a).otherwise(
            F.struct(F.concat(a["parts"], F.array(F.substr(F.col("row.text"), a["at"] + 1, s["start"] - a["at"]), label(s["kind"]))).alias("parts"), (-s["back"]).alias("at"))
        ),
        lambda a: F.concat(F.array_join(a["parts"], ""), F.substr(F.col("row.text"), a["at"] + 1)),
    )
    changed = joined.withColumn("changed", F.when(F.size("cuts") > 0, built).otherwise(F.col("row.text")))
    return changed.select(*[F.col("changed").alias(c) if c == "text" else F.col(f"row.`{c}`").alias(c) for c in docs.columns])
