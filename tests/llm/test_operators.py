"""Training-data operators on small cases: edge inputs, brute force, exact round trips, held-out accuracy."""

import hashlib
import random
import re
import zlib

import numpy as np
import pytest
from pyspark.sql import functions as F

from spatial_anon.llm import chat_collapse, decontaminate, disclosure, html_content, language_id, license_scan, line_templates, ngram_join, packing, winnowing
from spatial_anon.llm.queries import tokenizer_path

SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, uid string, words string, row string"
EDGE = [None, "", " \n ", "one", "a b c d e f g h i j k l", "a b c d e f g h i j k l", "x" * 5000, "é ß ñ 😀 " * 50, "9 " * 300]


def docs(spark, texts, schema=SCHEMA):
    rows = [(i, t, "en" if i % 2 else None, None, len(t or ""), "u", "w", "r") for i, t in enumerate(texts)]
    return spark.createDataFrame(rows, schema)


@pytest.fixture(scope="module")
def edge(spark):
    return docs(spark, EDGE)


def every(df):
    return df.toPandas()


def test_edge_rows_and_empty_tables(spark, edge):
    items = spark.createDataFrame([(1, "a b c d e f g h i j"), (2, None), (3, "")], "item_id bigint, text string")
    runs = [
        license_scan.scan_licenses,
        language_id.identify,
        lambda d: decontaminate.report(d, items),
        lambda d: decontaminate.report(d, items.limit(0)),
        winnowing.compare_with_next,
        lambda d: packing.pack(d, tokenizer_path()),
        disclosure.report,
        ngram_join.jaccard_components,
        line_templates.drop_recurring_lines,
    ]
    for run in runs:
        assert every(run(edge)).doc_id.nunique() == len(EDGE)
        assert len(every(run(edge.limit(0)))) == 0
    assert every(decontaminate.drop_documents(edge, items)).columns.tolist() == edge.columns
    assert len(every(ngram_join.keep_one_of_each(edge))) == len(EDGE) - 1
    assert len(every(disclosure.sanitise(edge))) == len(EDGE)


def test_license_lines(spark):
    out = every(license_scan.scan_licenses(docs(spark, ["Text.\nLicensed under the Apache License, Version 2.0.", "license", "Released under the MIT License"]))).set_index("doc_id")
    assert out.license.tolist()[0] == "Apache-2.0" and out.license[1] is None and out.license[2] == "MIT"
    assert out.unit[0] == "line" and out.place[0] == 1


def test_license_whole_wrapped_and_embedded(spark):
    bodies = {i: t for i, t in license_scan.TEMPLATES if len(t) > 400}
    prose = " ".join(letters(i) for i in range(300))
    texts = []
    for i, t in bodies.items():
        texts += [t, f"{prose}\nCopyright (c) 2001 Someone\n\n" + "\n".join(re.findall(r"(?:\S+\s+){1,9}", t + " ")) + f"\n{prose}"]
    texts += [f"{prose} This work is licensed under the GNU General Public License, version 3. {prose}", "Released under\nthe MIT License.", "Released under another License", f"{bodies['MIT']}\n{bodies['ISC']}", "// SPDX-License-Identifier: Zlib"]
    out = every(license_scan.scan_licenses(docs(spark, texts))).set_index("doc_id")
    for j, i in enumerate(bodies):
        assert out.license[2 * j] == out.license[2 * j + 1] == i and out.dice[2 * j] == 1 and out.dice[2 * j + 1] > 0.98
    rest = out.license[2 * len(bodies) :].tolist()
    assert rest[0] == "GPL-3.0" and rest[1] == "MIT" and rest[2] is None and rest[4] == "Zlib"
    assert {"ISC", "MIT"} <= set(out.licenses[2 * len(bodies) + 3].split(","))


def test_license_brute_ties_and_bad_threshold(spark):
    rng = random.Random(9)
    given = [("B", "a b c d"), ("A", "a b c d"), ("C", "a b a b c d e f"), ("D", "one"), ("E", "")]
    texts = ["\n".join(" ".join(rng.choices("abcdefgh", k=rng.randint(0, 9))) for _ in range(rng.randint(1, 4))) for _ in range(150)]
    grams = lambda w: set(zip(w, w[1:]))
    got = every(license_scan.scan_licenses(docs(spark, texts), given, threshold=0.6)).set_index("doc_id")
    for i, t in enumerate(texts):
        found = []
        for name, template in given:
            tw = template.split()
            parts = [("line", j, line.split()) for j, line in enumerate(t.split("\n"))]
            w = t.split()
            parts += [("window", j, w[j : j + len(tw)]) for j in range(len(w) - 1) if (w[j], w[j + 1]) in grams(tw)]
            for unit, j, part in parts:
                a, b = grams(part), grams(tw)
                if a and b and 2 * len(a & b) / (len(a) + len(b)) >= 0.6:
                    found.append((-2 * len(a & b) / (len(a) + len(b)), name, unit, j))
        best = min(found, default=(0, None, None, None))
        row = got.loc[i]
        assert (row.license, row.dice, row.unit) == (best[1], -best[0], best[2]) and (best[3] is None or row.place == best[3])
        assert row.licenses == ",".join(sorted({f[1] for f in found}))
    with pytest.raises(ValueError):
        license_scan.scan_licenses(docs(spark, texts), given, threshold=0)


def test_language_held_out():
    rng = random.Random(0)
    parts = {"aa": ["tha", "ing", "ere", "wh"], "bb": ["que", "eau", "oir", "ç"]}
    text = lambda lang: " ".join("".join(rng.choices(parts[lang], k=rng.randint(1, 3))) for _ in range(20))
    model = language_id.train([(lang, text(lang)) for lang in parts for _ in range(50)])
    truth = [lang for lang in parts for _ in range(50)]
    found, score = model.predict([text(lang) for lang in truth])
    assert found == truth and ((0 <= score) & (score <= 1)).all()
    assert model.predict([None, "123 !", ""])[0] == ["und"] * 3


def test_more_than_64_languages():
    rng = random.Random(1)
    names = [f"l{i:02d}" for i in range(70)]
    parts = {lang: ["".join(rng.choices("abcdefghijklmnopqrstuvwxyz", k=3)) for _ in range(12)] for lang in names}
    text = lambda lang: " ".join("".join(rng.choices(parts[lang], k=rng.randint(1, 3))) for _ in range(20))
    model = language_id.train([(lang, text(lang)) for lang in names for _ in range(20)])
    truth = [lang for lang in names for _ in range(3)]
    found, _ = model.predict([text(lang) for lang in truth])
    assert model.languages == names and sum(a == b for a, b in zip(found, truth, strict=True)) >= 0.97 * len(truth)


def test_language_masks_and_counts_brute():
    """Without false positives the corrected counts are the plain counts of n-grams that each language holds."""
    sample = [("aa", "one two two three"), ("bb", "deux trois deux"), ("cc", "zwei drei zwei drei")] * 4
    model = language_id.train(sample)
    for text in ("one deux zwei", "two two", "xyz"):
        counts, total = model.counts([text])
        h, _ = language_id.grams([text])
        assert total[0] == len(h)
        for i, lang in enumerate(model.languages):
            rates = {}
            for name in model.languages:
                tokens, c = np.unique(np.concatenate([language_id.grams([t])[0] for lang_, t in sample if lang_ == name]), return_counts=True)
                rates[name] = {t: x / c.sum() for t, x in zip(tokens.tolist(), c.tolist(), strict=True) if x >= language_id.MIN_COUNT}
            held = {t for t, r in rates[lang].items() if r >= language_id.SHARE * max(x.get(t, 0) for x in rates.values())}
            assert abs(counts[0][i] - sum(t in held for t in h.tolist())) < 0.01


def test_languages_tie_and_no_labels(spark):
    model = language_id.train([("bb", "abc abd"), ("aa", "abc abd")] * 5)
    assert model.predict(["abc"])[0] == ["aa"] and model.predict(["abc"])[1][0] == 0
    out = every(language_id.identify(docs(spark, ["some text", None]).withColumn("lang", F.lit(None).cast("string"))))
    assert set(out.lang_pred) == {"und"} and set(out.score) == {0.0}


def test_chat_keeps_maximal_conversations(spark):
    say = lambda c, *turns: [(c, i, "user" if i % 2 == 0 else "assistant", t) for i, t in enumerate(turns)]
    turns = spark.createDataFrame(say(1, "a") + say(2, "a", "b") + say(3, "a", "b", "c") + say(4, "a", "x") + say(5, "a", "x") + [(6, None, None, None)], "conv_id bigint, turn bigint, role string, text string")
    out = every(chat_collapse.render_conversations(turns)).set_index("conv_id")
    assert sorted(out.index) == [3, 4, 6]
    assert out.rendered[4] == "<|user|>\na\n<|end|>\n<|assistant|>\nx\n<|end|>\n"
    assert len(every(chat_collapse.render_conversations(turns.limit(0)))) == 0


def test_decontamination_brute(spark):
    rng = random.Random(1)
    word = lambda: rng.choice(["a", "b", "É", "C", "d1"])
    texts = [" ".join(word() for _ in range(rng.randint(0, 60))) for _ in range(60)]
    items = [" ".join(word() for _ in range(n)) for n in (1, 2, 3, 4, 5, 9, 10, 12)]
    table = spark.createDataFrame(list(enumerate(items)), "item_id bigint, text string")
    split = lambda t: re.findall(r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t))
    for window in (3, 10):
        for bound in (0, 1000):
            got = every(decontaminate.scan(docs(spark, texts), table, window=window, max_broadcast=bound)).set_index("doc_id")
            for i, t in enumerate(texts):
                w, hit, ids = split(t), set(), set()
                for j, item in enumerate(items):
                    iw = split(item)
                    size = min(window, len(iw))
                    for a in range(len(iw) - size + 1):
                        for b in range(len(w) - size + 1):
                            if w[b : b + size] == iw[a : a + size]:
                                hit |= set(range(b, b + size))
                                ids.add(str(j))
                assert got.n_hit[i] == len(hit) and list(got.item_ids[i]) == sorted(ids)
    left = every(decontaminate.strip_spans(docs(spark, ["keep one two three tail"]), spark.createDataFrame([(1, "One two THREE")], "item_id bigint, text string")))
    assert left.text[0] == "keep tail"


def test_winnowing_guarantee_and_ring(spark):
    rng = random.Random(2)
    texts = [" ".join(str(rng.randrange(50)) for _ in range(rng.randint(0, 80))) for _ in range(40)]
    texts[7] = texts[8]
    out = every(winnowing.compare_with_next(docs(spark, texts))).set_index("doc_id")
    for i in range(len(texts)):
        following = texts[i - 1]
        half = len(texts[i]) // 2
        edited = texts[i][: len(texts[i]) - half] + following[:half]
        assert out.edited_sha256[i] == hashlib.sha256(edited.encode()).hexdigest()
        assert 0 <= out.near_edited[i] <= 1
    assert out.fingerprint[7] == out.fingerprint[8] and out.near_next[8] == 1
    shared = "s1 s2 s3 s4 s5 s6"  # w + k - 1 words
    pair = every(winnowing.fingerprint(docs(spark, [f"p q r {shared} x", f"{shared} u v w"])))
    assert {e["hash"] for e in pair.fingerprint[0]} & {e["hash"] for e in pair.fingerprint[1]}


def test_winnowing_blocks(spark, monkeypatch):
    texts = [f"t{i} common words here {i}" for i in range(50)]
    whole = every(winnowing.compare_with_next(docs(spark, texts))).sort_values("doc_id")
    monkeypatch.setattr(winnowing, "BLOCK_ROWS", 7)
    parts = every(winnowing.compare_with_next(docs(spark, texts))).sort_values("doc_id")
    assert (whole.edited_sha256.values == parts.edited_sha256.values).all() and (whole.near_next.values == parts.near_next.values).all()


def test_packing_round_trip():
    rng = random.Random(3)
    texts = [None, "", "a", "Hi.  Two  blanks\n\n end ", " ".join("word%d." % rng.randrange(9) for _ in range(3000)), "x" * 9000] + [f"Sentence {i}. " * rng.randint(1, 60) for i in range(80)]
    path = tokenizer_path()
    enc = packing.encoder(path)
    pieces = list(packing.pack_partition(iter(enumerate(texts)), path, 0, 256))
    fill = {}
    by_doc = {}
    for doc, start, length, crc, whole, seq, offset in pieces:
        assert offset == fill.get(seq, 0)
        fill[seq] = offset + length
        by_doc.setdefault(doc, []).append((start, length, crc, whole))
    assert max(fill.values()) <= 256
    for i, t in enumerate(texts):
        ids = np.array([*enc.whole.encode(t or "", add_special_tokens=False).ids, packing.END], "<u4")
        at = 0
        for start, length, crc, whole in sorted(by_doc[i]):
            assert start == at and whole == len(ids) and crc == zlib.crc32(ids[at : at + length].tobytes())
            at += length
        assert at == len(ids)


def test_cuts_are_optimal():
    rng = random.Random(4)
    for _ in range(50):
        pos = np.cumsum([0] + [rng.randint(1, 40) for _ in range(9)])
        pen = np.array([0.0] + [rng.choice([0, 4, 32]) for _ in range(9)])
        length = 64

        def cost(cuts):
            return sum(pen[b] + (0 if (f := pos[b] - pos[a]) & (f - 1) == 0 else length - f) for a, b in zip(cuts, cuts[1:]))

        def best(j):
            return 0 if j == 0 else min((best(i) + cost([i, j]) for i in range(j) if pos[j] - pos[i] <= length))

        found = cost(packing.choose_cuts(pos, pen, length))
        assert found == best(9)


def test_special_tokens_keep_their_ids():
    enc = packing.encoder(tokenizer_path())
    for token in enc.added:
        for text in (f"a {token} b", token, f"x{token}{token} y."):
            assert enc.encode(text).tolist() == enc.whole.encode(text, add_special_tokens=False).ids
    assert enc.added and len(enc.encode(f"a {enc.added[0]} b")) == len(enc.encode("a")) + len(enc.encode(" ")) + 1 + len(enc.encode(" b"))


def test_personal_data_brute(spark):
    rng = random.Random(5)
    bits = ["a.b@c.de", "x@y", "@", "1.2.3.4", "1.2.3.4.5", "999.1.1.1", "0001.2.3.4", "4111 1111 1111 1111", "4111-1111-1111-1112", "12 34", "+1 (555) 123-4567", "+12", "++1 2 3 4 5 6 7 8 9", "é😀", "word", "_d@e.f.g-", "\n"]
    texts = ["".join(rng.choice(bits) + rng.choice([" ", "", "  "]) for _ in range(rng.randint(0, 25))) for _ in range(120)] + ["a@b." * 3000, "7" * 4000, "1.1." * 2000]
    got = every(disclosure.report(docs(spark, texts))).set_index("doc_id")
    patterns = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}

    def valid(kind, m):
        d = re.sub("[^0-9]", "", m)
        luhn = lambda: sum(sum(divmod(int(c) * (1 + i % 2), 10)) for i, c in enumerate(reversed(d))) % 10 == 0
        return {"email": lambda: True, "ip": lambda: all(int(p) <= 255 for p in m.split(".")), "card": lambda: 12 <= len(d) <= 19 and luhn(), "phone": lambda: 9 <= len(d) <= 15}[kind]()

    for i, t in enumerate(texts):
        spans = sorted((m.start(), j, f"{k}:{m.start()}:{m.end()}") for j, k in enumerate(patterns) for m in re.finditer(patterns[k], t) if valid(k, m[0]))
        assert got.base_sha256[i] == hashlib.sha256(",".join(s for *_, s in spans).encode()).hexdigest()


def test_disclosing_terms_are_found(spark):
    fillers = ["alpha beta gamma", "delta omega sigma", "kappa lambda theta", "zeta iota rho"]
    texts = [f"{f} zanzibar me@home.org said {f.split()[0]}{i}" for i, f in enumerate(fillers)] + [f"{f} nothing here" for f in fillers * 5]
    out = every(disclosure.report(docs(spark, texts))).set_index("doc_id")
    assert all("term:" in out.spans[i] for i in range(4)) and not any("term" in out.spans[i] for i in range(4, len(texts)))
    clean = every(disclosure.sanitise(docs(spark, texts))).set_index("doc_id")
    assert "zanzibar" not in clean.text[0] and "<email>" in clean.text[0] and clean.text[5] == texts[5]


def test_html_articles(spark):
    page = "<html><head><title>T</title><style>p{}</style><script>var t='</p>';</script></head><body><nav><ul><li><a href=x>Home</a></ul></nav><!-- ad --><div class=\"ad\">Buy now</div><article><h1>Head &amp; more</h1><p>One <b>wo</b>rd<br>two<p>three<aside>skip</aside><form><input> no</form><div class='comments'>no</div></article><footer>foot</footer>"
    pages = spark.createDataFrame([(1, "u", page, "x"), (2, None, None, "x"), (3, "u", "", "x"), (4, "u", "<p>plain words here stand for themselves and more", "x"), (5, "u", "<div><article>cut off <b>he", "x")], "page_id bigint, url string, html string, text string")
    out = every(html_content.extract(pages)).set_index("page_id")
    assert out.text[1] == "Head & more One word two three"
    assert out.text[2] == out.text[3] == "" and out.text[4] == "plain words here stand for themselves and more" and out.text[5] == "cut off he"
    assert len(every(html_content.extract(pages.limit(0)))) == 0


def _shingles(t):
    w = re.findall(r"[^\x20\x09-\x0D]+", "".join(c.lower() if "A" <= c <= "Z" else c for c in t or ""))
    return {tuple(w[i : i + 5]) for i in range(max(len(w) - 4, min(len(w), 1)))}


@pytest.mark.parametrize("frequent", [2, 1000])
def test_jaccard_components_brute(spark, monkeypatch, frequent):
    monkeypatch.setattr(ngram_join, "FREQUENT", frequent)
    rng = random.Random(6)
    base = [[str(rng.randrange(300)) for _ in range(rng.choice([3, 8, 30, 70, 200]))] for _ in range(12)]
    passage = [f"p{i}" for i in range(60)]
    texts = [None, "", "a", "A"]
    for b in base:
        for _ in range(rng.choice([1, 2, 12])):
            c = list(b)
            for _ in range(rng.choice([0, 1, 2, 4])):
                c[rng.randrange(len(c))] = f"e{rng.randrange(10**6)}"
            texts.append(" ".join(c))
    texts += [" ".join([*passage, *(f"q{i}{j}" for j in range(rng.choice([10, 14, 40])))]) for i in range(12)]
    sets = [_shingles(t) for t in texts]
    root = list(range(len(texts)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and 100 * both >= 80 * (len(sets[i]) + len(sets[j]) - both):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    got = every(ngram_join.jaccard_components(docs(spark, texts))).set_index("doc_id")
    assert [got.component_id[i] for i in range(len(texts))] == [find(i) for i in range(len(texts))]
    assert [got.n_shingles[i] for i in range(len(texts))] == [len(s) for s in sets]


def test_recurring_lines_go(spark):
    prose = lambda i: " ".join("".join(random.Random(f"{i} {j}").choices("abcdefgh", k=6)) for j in range(5 + i % 7))
    names = ["anna", "bert", "carl", "dora", "emil", "fred", "gina", "hans", "ines", "jost"]
    texts = [f"{prose(i)}\nShare this page with {i} friends\nPosted by our friend {names[i % 10]} on the weekly blog page today" for i in range(30)]
    out = every(line_templates.drop_recurring_lines(docs(spark, texts), with_counts=True)).set_index("doc_id")
    assert all(out.text[i] == prose(i) for i in range(30)) and set(out.n_dropped) == {2}
    copies = every(line_templates.drop_recurring_lines(docs(spark, ["same text\nagain"] * 40))).text
    assert set(copies) == {"same text\nagain"}


def letters(i):
    return "".join("abcdefghij"[int(c)] for c in str(i))


def test_lines_of_one_text_are_no_template(spark):
    """A template counts in different texts: many lines of one text are content."""
    texts = ["\n".join(f"The capital of {letters(i)}" for i in range(25))] + [f"plain {letters(i)} text" for i in range(3)]
    assert every(line_templates.drop_recurring_lines(docs(spark, texts))).set_index("doc_id").text.to_dict() == dict(enumerate(texts))
    spread = [f"plain {letters(i)}\nThe capital of {letters(i)}" for i in range(25)]
    assert set(every(line_templates.drop_recurring_lines(docs(spark, spread))).text) == {f"plain {letters(i)}" for i in range(25)}


def test_two_templates_and_other_lines_in_one_leaf(spark):
    kept = [f"Posted by our {letters(i)} a{letters(i)} b{letters(i)} c{letters(i)} d{letters(i)}" for i in range(60)]
    texts = [f"Posted by our {letters(i)} on the blog page\n{kept[i]}" for i in range(30)] + [f"{kept[i]}\nPosted by our {letters(i)} in the news desk" for i in range(30, 60)]
    # A word of a template replaced: such a line keeps no founder's key, but agrees in enough places.
    texts[7] = f"Posted by our {letters(7)} on the blog site\n{kept[7]}"
    assert every(line_templates.drop_recurring_lines(docs(spark, texts))).set_index("doc_id").text.to_dict() == dict(enumerate(kept))


def test_long_lines_go_from_few_texts_on(spark):
    passage = " ".join(f"word{letters(i)}" for i in range(60))
    texts = [f"only {letters(i)}\nThat.\n{passage}" for i in range(5)]
    assert set(every(line_templates.drop_recurring_lines(docs(spark, texts))).text) == {f"only {letters(i)}\nThat." for i in range(5)}
    assert set(every(line_templates.drop_recurring_lines(docs(spark, texts[:4]))).text) == set(texts[:4])


def test_jaccard_components_of_one_large_group(spark):
    """Many copies of one text with a few to many words changed: most pairs lie around the threshold."""
    rng = random.Random(5)
    base = [f"w{rng.randrange(5000)}" for _ in range(150)]
    texts = []
    for i in range(160):
        words = list(base)
        for _ in range(rng.choice([1, 2, 4, 6, 8, 12])):
            words[rng.randrange(150)] = f"z{rng.randrange(40)}"
        texts.append(" ".join(words))
    sets = [{tuple(t.split()[j : j + 5]) for j in range(146)} for t in texts]
    comp = list(range(len(texts)))
    for i in range(len(texts)):
        for j in range(i):
            shared = len(sets[i] & sets[j])
            if 100 * shared >= 80 * (len(sets[i]) + len(sets[j]) - shared) and comp[i] != comp[j]:
                low, high = sorted((comp[i], comp[j]))
                comp = [low if c == high else c for c in comp]
    assert 1 < len(set(comp)) < len(texts)
    got = every(ngram_join.jaccard_components(docs(spark, texts))).set_index("doc_id")
    assert [got.component_id[i] for i in range(len(texts))] == comp
