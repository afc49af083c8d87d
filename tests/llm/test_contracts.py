"""Contracts that the first tests left open: naive twins, clashing columns, unlabelled input, odd pages, hot groups."""

import random
from collections import defaultdict
from fractions import Fraction

import numpy as np
from test_operators import brute_components

from patternscope.llm import editprint, language, mixing, neardup, secrets, toxicity, webtext


def naive_phrases(sample: str, line: str, window: int) -> int:
    n = 0
    for w in range(0, len(line), window):
        part, i = line[w : w + window], 0
        while i < len(part):
            k = 1
            while i + k <= len(part) and part[i : i + k] in sample:
                k += 1
            i, n = i + max(1, k - 1), n + 1
    return n


def test_phrases_are_longest_matches(monkeypatch):
    monkeypatch.setattr(language, "WINDOW", 37)
    rng = random.Random(1)
    samples = tuple((x, " " + " ".join("".join(rng.choice(al) for _ in range(rng.randint(1, 5))) for _ in range(60))) for x, al in (("a", "abcd"), ("b", "abxyé")))
    texts = ["".join(rng.choice("abcdxyé z½1 ") for _ in range(rng.randint(0, 150))) for _ in range(200)]
    got = language.CrossParser(samples).totals(texts)
    for i, t in enumerate(texts):
        line = language.letter_line(t)
        assert got[i].tolist() == [naive_phrases(s, line, 37) for _, s in samples] + [sum(c.isalpha() for c in line)]
    assert language.letter_line("½ ²") == "" and language.letter_line("a½b Ⅷ") == " a b"


def test_language_without_labels(spark):
    df = spark.createDataFrame([(1, "some words", None, 3), (2, "½ ² 12", None, 4), (3, None, None, 5)], "doc_id long, text string, lang string, keep int")
    assert {r.doc_id: r.lang_pred for r in language.language_report(df).collect()} == {1: "und", 2: "und", 3: "und"}
    assert [tuple(r) for r in language.keep_identified(df, language.fit(df)).collect()] == [(1, "some words", None, 3)]


def test_clashing_columns(spark):
    schema = "doc_id long, text string, source string, spans string, blob string, whole_ string, copies_ int, key int, row int, copies int, size int, n_chars long"
    rows = [(i, f"word {i} token=abcdef{i}", "ab"[i % 2], "s", "b", "w", 1, 2, 3, 4, 5, 9) for i in range(40)]
    df = spark.createDataFrame(rows, schema)
    red = secrets.redact(df)
    assert red.columns == df.columns and all(r.text.endswith("[secret]") and r.spans == "s" and r.blob == "b" and r.n_chars == len(r.text) for r in red.collect())
    mixed = mixing.mixed_documents(df)
    assert mixed.columns == df.columns and {tuple(r) for r in mixed.collect()} <= set(rows)


def test_mix_meets_its_targets(spark, monkeypatch):
    """Targets equal shares worked out by hand; taken words lie within the short last blocks of the shards."""
    monkeypatch.setattr(mixing, "FAN", 3)
    rng = random.Random(2)
    rows = [(i, "w " * rng.randint(0, 30), rng.choice("abc")) for i in range(600)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id long, text string, source string"), shard_docs=20)
    out = got.collect()
    taken, target = defaultdict(int), {}
    for r in out:
        assert 0 <= r.taken <= 2 * r.size
        taken[r.source] += r.taken
        target[r.source] = r.target
    words = {s: sum(r.size for r in out if r.source == s) for s in "abc"}
    want = mixing.capped_targets([words[s] for s in "abc"], [3.0, 1.0, 2.0], 1.5 * sum(words.values()), 2)
    assert [target[s] for s in "abc"] == want
    block = max(1, min(64, min(words.values()) // 256))
    shards = {s: -(-sum(r.source == s for r in out) // 20) for s in "abc"}  # the last block of each is short and may be taken twice
    print({s: (taken[s], target[s], shards[s], block) for s in "abc"})
    assert all(abs(taken[s] - target[s]) <= (2 * shards[s] + 1) * block for s in "abc")
    left, free, share = Fraction(3, 2) * sum(words.values()), list("abc"), {"a": 3, "b": 1, "c": 2}  # the shares by hand
    hand = {}
    while True:
        over = [s for s in free if left * share[s] / sum(share[x] for x in free) > 2 * words[s]]
        if not over:
            hand |= {s: left * share[s] / sum(share[x] for x in free) for s in free}
            break
        for s in over:
            hand[s], free = Fraction(2 * words[s]), [x for x in free if x != s]
            left -= 2 * words[s]
    assert all(abs(float(hand[s]) - target[s]) < 1e-6 for s in "abc")


def test_pages_keep_what_is_text():
    blocks = lambda h: [t for _, t, _ in webtext.leaf_blocks(h)]
    assert blocks("<p class=it's>Hello world.") == ["Hello world."]
    assert blocks("<p>a <object data=x>b</object> c<math><mi>x</mi></math> d<video src=x>e") == ["a b cx de"]
    assert blocks('<p a="1>2" b=\'3>4\' c=d"e>x</p><!-->y<!-- z --!>w') == ["x", "yw"]
    assert blocks("<p>a &lt; b <  c\n\td &amp;&#x41;</p><script>if (a<b) '</p>'</script>t") == ["a < b < c d &A", "t"]
    assert blocks("<svg>never closed") == ["never closed"] and blocks("") == []
    deep = "<div>" * 30000 + "<li>x" + "</div>" * 30000
    assert blocks(deep) == ["x"] and blocks("<div><li>a" * 5000) == ["a"] * 5000


def naive_walk(text: str, seed: int, slots: int) -> list[int]:
    classes, at, out, j = editprint.classes_of(text), 0, [0] * slots, 0
    while at < len(classes):
        block, step = divmod(j, editprint._ROWS)
        c = int(classes[at])
        keep, _ = editprint._ranks(seed, slots, 1 << block.bit_length())
        if keep[j]:
            mark = (((c + (j * 2654435761 & 0xFFFFFFFF)) & 0xFFFFFFFF) * 2246822519 + (j % slots) * 151 + 17 & 0xFFFFFFFF) >> 24
            out[j % slots] = max(mark, 1)
        at += int(editprint._moves(seed, block)[step, c])
        j += 1
    return out


def test_walk_is_one_step_at_a_time():
    rng = random.Random(4)
    texts = ["", "a", "é😀", "".join(rng.choice("abc de") for _ in range(700)), "x" * 3000, "".join(rng.choice("abcdefgh ") for _ in range(5000))]
    got = editprint.walk([editprint.classes_of(t) for t in texts], 7, 128)
    assert [g.tolist() for g in got] == [naive_walk(t, 7, 128) for t in texts]
    short = editprint.walk([editprint.classes_of("".join(rng.choice("abcdefghij") for _ in range(12))) for _ in range(40)], 7, 128)
    assert np.mean([editprint.likeness(a, b) for a, b in zip(short[::2], short[1::2])]) < 0.3
    assert editprint.likeness(got[:1], got[:1]).tolist() == [1.0]


def test_large_candidate_groups(spark):
    """Two families of near copies that share a frame, in blocks of 8: equal to every pair compared."""
    rng = random.Random(9)
    frame = [f"f{i}" for i in range(60)]
    rows = []
    for family in range(2):
        own = frame + [f"o{family}-{i}" for i in range(60)]
        for i in range(60):
            w = list(own)
            for _ in range(rng.randint(0, 5)):
                w[rng.randrange(len(w))] = f"x{rng.random()}"
            rows.append((family * 1000 + i, " ".join(w)))
    want = brute_components(rows)
    got = neardup.near_duplicates(spark.createDataFrame(rows, "doc_id long, text string"), block=8, bands=64, rows=2, sure=0.3).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == want


def test_toxic_vectors_are_cosines(spark):
    """Scores of a small table against neighbours found by dense cosines over the model's own terms."""
    rng = random.Random(6)
    words = [f"plain{i}" for i in range(30)]
    rows = [(i, " ".join(rng.choices(words, k=40)) + (" vilename vilething" if i % 4 == 0 else "")) for i in range(200)]
    docs = spark.createDataFrame(rows, "doc_id long, text string")
    labels = spark.createDataFrame([(i, int(i % 4 == 0)) for i in range(200)], "doc_id long, toxic int")
    got = {r.doc_id: r for r in toxicity.toxicity_report(docs, labels).collect()}
    held = [r for r in got.values() if r.held_out]
    assert held and all(r.predicted == int(r.doc_id % 4 == 0) and 0 <= r.score <= 1 for r in held)
    assert all(e % 4 == 0 for r in held if r.predicted for e in r.evidence) and all(r.evidence for r in held if r.predicted)
