"""Terms, values and texts are counted over different texts; values seen once are judged too."""

import math
import random
import re

from spatial_anon.llm import disclosure


def letters(i):
    return "".join("abcdefghij"[int(c)] for c in f"{i:03d}")


def spans(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    return {r.doc_id: r.spans for r in disclosure.report(docs).collect()}


def test_value_seen_once(spark):
    text = "common quixote solo@home.org common"
    out = spans(spark, [text] + [f"common words {letters(i)}" for i in range(40)])
    assert out[0] == "term:7:14,email:15:28" and not any(out[i] for i in range(1, 41))


def test_hot_group_of_copies(spark):
    held = [f"common {letters(i)} zanzibar me@home.org" for i in range(4)]
    other = [f"common words {letters(i)}" for i in range(40, 80)]
    once = spans(spark, held + other)
    # Neither copies of what holds the value nor copies of other texts change what discloses.
    hot = spans(spark, held + other + held[:1] * 150 + other[:1] * 90)
    assert "term:11:19" in once[0] and "term:0:6" not in once[0] and all(hot[i] == once[i] for i in once)


def test_entity_words_disclose_and_stop_words_do_not(spark):
    held = [f"patient Quillon number {letters(i)} lives near the old bridge and his card is 4111 1111 1111 1111" for i in range(50)]
    other = [f"the {letters(i)} and his friend lives near number {letters(i + 1)} is old card patient bridge" for i in range(50, 400)]
    out = spans(spark, held + other)
    for i in range(50):
        words = {held[i][int(a) : int(b)] for kind, a, b in (s.split(":") for s in out[i].split(",")) if kind == "term"}
        assert "Quillon" in words and not words & {"and", "his", "the", "old", "bridge", "patient"}
    assert not any(out[i] for i in range(50, 400))


def test_terms_brute(spark):
    """Flagged terms are those whose score over all pairs of value and term reaches the threshold."""
    rng = random.Random(8)
    words = [letters(i) for i in range(60)]
    values = [f"v{i}@x.org" for i in range(8)]
    texts = [" ".join(rng.choices(words, weights=[1 / (j + 1) for j in range(60)], k=rng.randint(0, 12)) + (rng.sample(values, rng.choice([1, 1, 2, 3])) if rng.random() < 0.4 else [])) for _ in range(200)]
    texts += texts[:30]
    different = set(texts)
    terms = {t: set(re.findall(r"[a-z]{3,}", re.sub(r"\S+@\S+", " ", t))) for t in different}
    held = {t: set(re.findall(r"\S+@\S+", t)) for t in different}
    n = len(different)
    got = spans(spark, texts)
    for i, t in enumerate(texts):
        expected = set()
        for v in held[t]:
            c_v = sum(v in held[x] for x in different)
            for w in terms[t]:
                c_t, c_vt = sum(w in terms[x] for x in different), sum(w in terms[x] and v in held[x] for x in different)
                if math.log(n * c_vt / (c_v * c_t)) / math.log(n / c_v) >= 0.9 - 1e-9:
                    expected.add(w)
        found = {t[int(a) : int(b)] for kind, a, b in (s.split(":") for s in got[i].split(",") if s) if kind == "term"}
        assert found == expected


def test_given_entities(spark):
    texts = ["Ada Byron wrote the notes", "notes by Adam", None] + [f"the notes {letters(i)}" for i in range(40)]
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id bigint, text string")
    out = {r.doc_id: r for r in disclosure.report(docs, entities=("Ada Byron", "Ada")).collect()}
    assert out[0].spans.split(",")[0] == "entity:0:9" and "term:10:15" in out[0].spans and out[1].spans == out[2].spans == ""
    assert out[0].base_sha256 == out[1].base_sha256
    clean = {r.doc_id: r.text for r in disclosure.sanitise(docs, entities=("Ada Byron",), remove_terms=True).collect()}
    assert clean[0] == "<entity>  the notes" and clean[1] == texts[1] and clean[2] is None
