"""Brute-force twins, very long texts, repeated and null ids, and the pipeline on a small table."""

import random
import re
import zlib

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

from spatial_anon.llm import chat_collapse, decontaminate, disclosure, html_content, language_id, license_scan, line_templates, ngram_join, packing, winnowing
from spatial_anon.llm.queries import tokenizer_path

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, uid string, words string, row string"


def docs(spark, texts):
    return spark.createDataFrame([(i, t, "en", None, len(t or ""), "u", "w", "r") for i, t in enumerate(texts)], SCHEMA)


def rows(df, key="doc_id"):
    return {r[key]: r for r in df.collect()}


def letters(i):
    return "".join("abcdefghij"[int(c)] for c in str(i))


def _signed(x):
    return x - 2**64 if x >> 63 else x


def _fingerprint(text, k, w):
    """Selected (hash, place) pairs, gram by gram and window by window."""
    words = [x for x in re.split(r"[ \t\n\x0b\f\r]+", text) if x]
    each = [xxhash.xxh64_intdigest(x.encode(), 42) for x in words]
    grams = []
    for i in range(max(len(words) - k + 1, min(len(words), 1))):
        h = 42
        for x in each[i : i + k]:
            h = xxhash.xxh64_intdigest((x).to_bytes(8, "little"), h)
        grams.append(_signed(h))
    out = []
    for i in range(max(len(grams) - w + 1, min(len(grams), 1))):
        window = grams[i : i + w]
        at = i + max(j for j, g in enumerate(window) if g == min(window))
        if (grams[at], at) not in out:
            out.append((grams[at], at))
    return out


@pytest.mark.parametrize(("k", "w"), [(3, 4), (1, 3), (2, 1)])
def test_winnowing_brute(spark, k, w):
    rng = random.Random(12)
    texts = ["", "one", "one two", "a a a a a a a a", "a b a b a b a b"] + [" ".join(rng.choices("abcd", k=rng.randint(0, 30))) for _ in range(40)]
    found = [_fingerprint(t, k, w) for t in texts]
    for i, r in rows(winnowing.fingerprint(docs(spark, texts), k, w)).items():
        assert [(e.hash, e.place) for e in r.fingerprint] == found[i]
    alike = lambda a, b: 1.0 if not a | b else len(a & b) / len(a | b)
    names = lambda f: {h for h, _ in f}
    for i, r in rows(winnowing.compare_with_next(docs(spark, texts), k, w)).items():
        following, half = texts[i - 1], len(texts[i]) // 2
        edited = _fingerprint(texts[i][: len(texts[i]) - half] + following[:half], k, w)
        assert r.fingerprint == " ".join(f"{h & (2**64 - 1):X}@{p}".lower() for h, p in found[i])
        assert r.near_next == alike(names(found[i]), names(_fingerprint(following, k, w))) and r.near_edited == alike(names(found[i]), names(edited))


def test_recurring_lines_brute(spark):
    """Lines that differ in their first words found no common template: only those that recur by themselves go."""
    rng = random.Random(13)
    pool = [" ".join(f"{letters(i)}{letters(j)}x{'y' * j}" for j in range(rng.choice([1, 2, 3, 6]))) for i in range(60)]
    texts = ["\n".join(rng.choices(pool, weights=[1 / (i + 1) for i in range(60)], k=rng.randint(1, 12)) + [f"own {letters(n)}"] * (n % 2)) for n in range(60)]
    texts += texts[:20]
    different = set(texts)
    held = {line: sum(line in t.split("\n") for t in different) for line in pool}
    gone = {line for line, c in held.items() if c >= line_templates.MIN_DOCS or c >= line_templates.LONG_DOCS and len(line.split()) >= line_templates.LONG_WORDS}
    assert gone and any(c > 1 for line, c in held.items() if line not in gone)
    templates = {(f"own {letters(n)}") for n in range(60)}
    for i, r in rows(line_templates.drop_recurring_lines(docs(spark, texts))).items():
        kept = [x for x in texts[i].split("\n") if x not in gone]
        assert [x for x in r.text.split("\n") if x and x not in templates] == [x for x in kept if x not in templates]


PAGES = [
    ('<body><nav><a href="/">Home</a> <a href="/b">Blog</a></nav><main><article><h1>One</h1><p>{0}</p><p>{1}</p></article></main><footer>All rights reserved</footer>', True),
    ('<body><div class="menu"><ul><li>Home<li>Blog</ul></div><div><h2>One</h2><p>{0}<p>{1}</div><div id="comments">Nice post</div><div class="cookie-banner">We use cookies</div>', False),
    ('<body><header><h1>Site</h1></header><article><h1>One</h1><p>{0}</article><article><p>{1}</article><aside>Read more</aside>', True),
]


def test_pages_gold(spark):
    rng = random.Random(14)
    prose = lambda: " ".join("".join(rng.choices("abcdefgh", k=5)) for _ in range(40)) + "."
    given, gold = [], []
    for i in range(60):
        page, _ = PAGES[i % 3]
        a, b = prose(), prose()
        given.append((i, f"u{i}", page.format(a, b), "x"))
        gold.append(f"One {a} {b}")
    out = rows(html_content.extract(spark.createDataFrame(given, "page_id bigint, url string, html string, text string")), "page_id")
    assert sum(out[i].text == gold[i] for i in range(60)) == 60 and all(out[i].n_chars == len(out[i].text) for i in range(60))


def test_pages_without_labels(spark):
    page = "<body><nav><a>Home</a></nav><div><p>" + "plain words " * 30 + "</p></div><footer>foot</footer>"
    out = rows(html_content.extract(spark.createDataFrame([(1, "u", page)], "page_id bigint, url string, html string")), "page_id")
    assert out[1].text == ("plain words " * 30).strip()


def test_very_long_text(spark):
    """A text of over a megabyte goes through every operator as a whole."""
    rng = random.Random(15)
    vocabulary = [letters(i * 7919 % 100_003) for i in range(20_000)]
    body = " ".join(rng.choices(vocabulary, k=200_000))
    text = f"{body} me@home.org\nReleased under the MIT License.\n{body[:1000]} q0 q1 q2 q3 q4 q5 q6 q7 q8 q9"
    assert len(text) > 10**6
    d = docs(spark, [text, "short"])
    words = text.split()
    assert rows(license_scan.scan_licenses(d))[0].license == "MIT"
    items = spark.createDataFrame([(1, " ".join(f"q{i}" for i in range(10)))], "item_id bigint, text string")
    hit = rows(decontaminate.report(d, items))
    assert hit[0].n_hit == 10 and hit[0].n_words == len(re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", text.lower())) and hit[1].n_hit == 0
    assert rows(winnowing.fingerprint(d))[0].fingerprint[-1].place >= len(words) - 7
    assert rows(disclosure.report(d))[0].n_email == 1
    sets = rows(ngram_join.jaccard_components(d))
    assert sets[0].n_shingles == len({tuple(words[i : i + 5]) for i in range(len(words) - 4)})
    pieces = packing.pack(d, tokenizer_path()).filter("doc_id = 0").collect()
    assert sum(p.length for p in pieces) == pieces[0].doc_tokens
    assert rows(line_templates.drop_recurring_lines(d))[0].text == text
    assert set(rows(language_id.identify(d))) == {0, 1}


def test_words_longer_than_a_piece():
    """A word that is cut by the pieces in which long texts are hashed."""
    a = b"x" * (ngram_join.HASH_BYTES - 3) + b" Yz " + b"w" * (2 * ngram_join.HASH_BYTES) + b" b c d"
    plain = ngram_join._long_words(np.frombuffer(a, np.uint8))
    assert len(plain) == 6 and plain[3] == ngram_join._long_words(np.frombuffer(b"b", np.uint8))[0]
    longer = ngram_join._long_words(np.frombuffer(b"w" * (2 * ngram_join.HASH_BYTES), np.uint8))
    assert plain[2] == longer[0] and plain[1] == ngram_join._long_words(np.frombuffer(b"yZ", np.uint8))[0]


def test_runs_of_large_keys():
    import pyarrow as pa

    key = np.repeat([1, 2, 3], [5, 50, 4])
    batches = [pa.record_batch([pa.array(key[i : i + 7])], names=["key"]) for i in range(0, len(key), 7)]
    old, ngram_join.RUN_ROWS = ngram_join.RUN_ROWS, 15
    try:
        parts = [(t.column("key").to_pylist(), large) for t, large in ngram_join._runs(iter(batches))]
    finally:
        ngram_join.RUN_ROWS = old
    assert [k for p, _ in parts for k in p].count(1) == 5 and [k for p, _ in parts for k in p].count(3) == 4
    twos = [(p.count(2), large) for p, large in parts if 2 in p]
    assert sum(c for c, _ in twos) == 50 + len(twos) - 1 and all(large == 2 for _, large in twos)


def test_large_groups_by_blocks(spark, monkeypatch):
    """Members of a large key are compared by blocks, and its rows come in parts: the components stay the same."""
    rng = random.Random(16)
    passage = [f"p{i}" for i in range(40)]
    texts = []
    for i in range(60):
        words = passage + [f"g{i % 7}w{j}" for j in range(12)]
        for _ in range(rng.choice([0, 0, 1])):
            words[rng.randrange(len(words))] = f"z{rng.randrange(99)}"
        texts.append(" ".join(words))
    whole = {i: r.component_id for i, r in rows(ngram_join.jaccard_components(docs(spark, texts))).items()}
    monkeypatch.setattr(ngram_join, "BLOCK", 8)
    monkeypatch.setattr(ngram_join, "RUN_ROWS", 12)
    assert {i: r.component_id for i, r in rows(ngram_join.jaccard_components(docs(spark, texts))).items()} == whole
    assert 1 < len(set(whole.values())) < 60


def test_repeated_and_null_ids(spark):
    texts = ["same words in this text here", "same words in this text here", "other text\nwith two lines", None]
    d = spark.createDataFrame([(None, texts[0]), (5, texts[1]), (5, texts[1]), (5, texts[2]), (None, texts[3])], "doc_id bigint, text string")
    items = spark.createDataFrame([(1, "two lines")], "item_id bigint, text string")
    for run in (license_scan.scan_licenses, language_id_und, winnowing.compare_with_next, disclosure.report, ngram_join.jaccard_components, line_templates.drop_recurring_lines, lambda x: decontaminate.report(x, items)):
        assert run(d).count() == 5
    assert decontaminate.drop_documents(d, items).count() == 4 and disclosure.sanitise(d).count() == 5
    assert packing.pack(d, tokenizer_path()).count() == 5
    assert ngram_join.keep_one_of_each(d).filter("doc_id is null").count() == 2


def language_id_und(d):
    return language_id.identify(d.withColumn("lang", F.lit(None).cast("string")))


def test_chat_with_clashing_columns(spark):
    turns = spark.createDataFrame([(1, 0, "user", "a", 9, "x"), (2, 0, "user", "a", 9, "x"), (2, 1, "assistant", "b", 9, "x")], "conv_id bigint, turn bigint, role string, text string, place int, n string")
    assert [r.conv_id for r in chat_collapse.render_conversations(turns).collect()] == [2]


def test_pipeline(spark, tmp_path):
    import corpus_pipeline

    d = "/root/testdata/sf0.001"
    for name in ("documents", "benchmark"):
        spark.read.parquet(f"{d}/{name}.parquet").write.parquet(f"{tmp_path}/{name}.parquet")
    given = spark.read.parquet(f"{tmp_path}/documents.parquet")
    kept, counts = given, []
    for name, stage in corpus_pipeline.STAGES[:-1]:
        kept = spark.createDataFrame(stage(spark, kept, str(tmp_path)).toPandas(), given.schema)
        assert kept.columns == given.columns
        counts.append((name, kept.count()))
    assert [n for n, _ in corpus_pipeline.STAGES] == ["language_id", "line_dedup", "ngram_jaccard_join", "benchmark_decontamination", "packing"]
    texts = {r.doc_id: r.text or "" for r in kept.collect()}
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    windows = set()
    for r in spark.read.parquet(f"{tmp_path}/benchmark.parquet").collect():
        w = split(r.text)
        size = min(10, len(w))
        windows |= {tuple(w[i : i + size]) for i in range(len(w) - size + 1) if size}
    for t in texts.values():
        w = split(t)
        assert not any(tuple(w[i : i + n]) in windows for n in {len(x) for x in windows} for i in range(len(w) - n + 1))
    shingles = lambda t: {tuple(w[i : i + 5]) for w in [t.lower().split()] for i in range(max(len(w) - 4, min(len(w), 1)))}
    sets = [s for t in texts.values() if (s := shingles(t))]
    for i, a in enumerate(sets):
        assert not any(100 * len(a & b) >= 80 * len(a | b) for b in sets[:i])
    whole = packing.encoder(tokenizer_path()).whole
    pieces = {}
    for r in corpus_pipeline.run(spark, str(tmp_path)).collect():
        pieces.setdefault(r.doc_id, []).append(r)
    assert set(pieces) == set(texts)
    for i, t in texts.items():
        ids = np.array([*whole.encode(t, add_special_tokens=False).ids, packing.END], "<u4")
        at = 0
        for r in sorted(pieces[i], key=lambda r: r.start):
            assert r.start == at and r.ids_crc32 == zlib.crc32(ids[at : at + r.length].tobytes())
            at += r.length
        assert at == len(ids)


def test_keys_of_the_same_sets_are_compared_once(spark):
    from spatial_anon.llm import ngram_join

    member = lambda key, sets: [(key, s, -s, small, s % 2) for s, small in sets]
    same, other = [(1, True), (2, False), (3, True)], [(1, True), (2, True), (3, True)]
    # 50 has the members of 40 as a set, one of them twice; 60 has one component only.
    rows = member(10, same) + member(20, same[::-1]) + member(30, other) + member(40, [(1, True), (2, True)]) + member(50, [(1, True), (1, True), (2, True)]) + member(60, [(1, True), (3, True)])
    got = ngram_join._different(spark.createDataFrame(rows, "key bigint, sa bigint, sb bigint, small boolean, comp bigint"))
    assert sorted(tuple(r) for r in got.collect()) == [(10, 3), (30, 3), (40, 2), (50, 3)]
