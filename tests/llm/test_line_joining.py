"""A line joins whatever template it agrees with, also one that is nowhere the largest."""

from spatial_anon.llm import line_templates


def _word(i):
    return "w" + "".join("abcdefghij"[int(c)] for c in str(i))


def test_a_line_is_held_against_every_template(spark):
    # Places of the small template that larger ones share; None is a field. All begin alike.
    base = ["the", "same", "start", "b3", "b4", "b5", "b6", "b7", None, None]
    base = [t and t.translate(str.maketrans("34567", "vwxyz")) for t in base]
    share = lambda keep, own: ["the", "same", "start"] + [base[p] if p in keep else f"{own}{'abcdefghij'[p]}" if p in own_places[own] else None for p in range(3, 10)]
    own_places = {"one": {3, 6}, "two": {3, 4}, "three": {4, 5, 6}}
    kinds = [(base, 20), (share({3}, "three"), 22), (share({4, 5}, "one"), 24), (share({6, 7}, "two"), 26)]
    texts, fresh = [], iter(range(10**6))
    for tokens, times in kinds:
        texts += [" ".join(t or _word(next(fresh)) for t in tokens) for _ in range(times)]
    stray = " ".join([*base[:7], *(_word(next(fresh)) for _ in range(3))])
    far = " ".join([*base[:6], *(_word(next(fresh)) for _ in range(4))])
    docs = spark.createDataFrame(list(enumerate([*texts, stray, far])), "doc_id bigint, text string")
    out = {r.doc_id: r.text for r in line_templates.drop_recurring_lines(docs).collect()}
    # It agrees with the small template in seven of ten places, the other line in six.
    assert out.pop(len(texts)) == "" and out.pop(len(texts) + 1) == far
    assert set(out.values()) == {""}
