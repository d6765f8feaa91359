"""Near duplicates, decontamination and their place in the pipeline, against brute force."""

import random

import pytest
from nbrmine.llm import common, decontam, jaccard

from .conftest import ODD, make


def copies(seed, n=30, vocabulary=400):
    r = random.Random(seed)
    words = [f"w{i}" for i in range(vocabulary)]
    texts = []
    for g in range(n):
        base = [r.choice(words) for _ in range(r.choice([1, 2, 3, 8, 40, 120, 300]))]
        texts.append(" ".join(base))
        for _ in range(r.randrange(4)):
            new = list(base)
            for _ in range(r.choice([0, 0, 1, 2, 5])):
                new[r.randrange(len(new))] = r.choice(words)
            texts.append(("  " if r.random() < 0.3 else " ").join(new).upper() if r.random() < 0.2 else " ".join(new))
    passage = " ".join(r.choice(words) for _ in range(60))
    texts += [passage + " " + " ".join(r.choice(words) for _ in range(r.choice([5, 10, 100]))) for _ in range(25)]
    return texts


def brute(texts, k, num, den):
    sets = []
    for t in texts:
        w = (t or "").encode().lower().split()
        sets.append({tuple(w[i : i + k]) for i in range(len(w) - k + 1)} if len(w) >= k else ({tuple(w)} if w else set()))
    root = list(range(len(texts)))

    def find(i):
        while root[i] != i:
            i = root[i]
        return i

    for i in range(len(texts)):
        for j in range(i):
            both = len(sets[i] & sets[j])
            if both and den * both >= num * (len(sets[i]) + len(sets[j]) - both):
                a, b = sorted((find(i), find(j)))
                root[b] = a
    return {i: (len(s), find(i)) for i, s in enumerate(sets)}


@pytest.mark.parametrize("k,num,den", [(3, 90, 100), (5, 80, 100), (1, 50, 100)])
def test_components(spark, k, num, den):
    texts = copies(k)
    got = jaccard.near_duplicates(make(spark, texts), jaccard.Similarity(k, num, den)).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute(texts, k, num, den) and len(got) == len(texts)


@pytest.mark.parametrize("bytes_,hot,small", ((8 << 20, 100_000, 10**6), (400, 3, 10**6), (400, 3, 0)))
def test_bridges_and_blocks(spark, monkeypatch, bytes_, hot, small):
    """A chain whose ends differ is one component, also where a tile has many blocks, elements are hot or tables large."""
    from nbrmine.llm import common

    monkeypatch.setattr(jaccard, "BLOCK", 4)
    monkeypatch.setattr(jaccard, "BLOCK_BYTES", bytes_)
    monkeypatch.setattr(jaccard, "HOT", hot)
    monkeypatch.setattr(jaccard, "HOT_SHARE", 1.0 if hot < 10 else 0.01)
    monkeypatch.setattr(common, "SMALL_ROWS", small)
    base = [f"b{i}" for i in range(60)]
    texts = []
    for s in range(25):
        texts.append(" ".join(base))
        base = list(base)
        base[(s * 7) % 60] = f"x{s}"
    how = jaccard.Similarity(1, 90, 100)
    got = jaccard.near_duplicates(make(spark, texts), how).collect()
    assert {r.doc_id: (r.n_shingles, r.component_id) for r in got} == brute(texts, 1, 90, 100) and {r.component_id for r in got} == {0}


def test_odd_documents(spark, odd):
    got = jaccard.near_duplicates(odd, jaccard.Similarity(3, 90, 100)).collect()
    by = {r.doc_id: r for r in got}
    assert len(got) == len(ODD) + 2 and by[8].component_id == 7 and by[0].component_id == 0 and by[0].n_shingles == 0 and by[2].component_id == 2 and by[3].n_shingles == 1
    assert jaccard.near_duplicates(odd.limit(0)).count() == 0


def test_prefixes_meet():
    for num, den in ((90, 100), (80, 100)):
        how = jaccard.Similarity(3, num, den)
        bounds = how.bands(3000)
        band = lambda n: max(i for i, b in enumerate(bounds) if b <= n)
        for n in range(1, 3000, 7):
            most = n * den // num
            assert band(most) - band(n) <= 1
            assert how.prefix(n) + -(-n * num // den) > n


ITEMS = [" ".join(f"q{i}x{j}" for j in range(n)) for i, n in enumerate((8, 15, 40, 5))]


def leak(text, at, other):
    w = text.split()
    w[at] = other
    return " ".join(w)


def test_decontamination(spark):
    bench = spark.createDataFrame([(i, t) for i, t in enumerate(ITEMS)] + [(9, None), (None, "x")], "item_id long, text string")
    texts = [
        "clean words only " * 30, "before " + ITEMS[1] + " after", ITEMS[1].upper().replace(" ", ", "), leak(ITEMS[1], 7, "other"), leak(leak(ITEMS[2], 11, "u"), 25, "v"),
        "pre " + " ".join(ITEMS[2].split()[10:26]) + " post", " ".join(ITEMS[2].split()[:9]), ITEMS[0], ITEMS[3], " ".join(ITEMS[2].split()[::2]), None, "", "a", ITEMS[1] + " " + ITEMS[2],
    ]
    got = {r.doc_id: sorted(o.item_id for o in r.overlaps) for r in decontam.decontaminate(make(spark, texts), bench).collect()}
    assert got == {0: [], 1: [1], 2: [1], 3: [1], 4: [2], 5: [2], 6: [], 7: [0], 8: [3], 9: [], 10: [], 11: [], 12: [], 13: [1, 2]}


@pytest.mark.parametrize("small", (10**6, 0))
def test_joined_and_sent_benchmarks_agree(spark, monkeypatch, small):
    """Random passages with substitutions, ids that are text, hot passages, equal texts, extra columns."""
    from nbrmine.llm import common

    r = random.Random(5)
    items = [" ".join(f"v{r.randrange(50)}" for _ in range(r.choice((3, 5, 6, 7, 8, 11, 20, 60)))) for _ in range(60)]
    texts = []
    for k in range(80):
        w = r.choice(items).split()
        for _ in range(r.choice((0, 0, 1, 3))):
            w[r.randrange(len(w))] = "x"
        texts.append(" ".join(["a", "b"] * r.randrange(9) + w[r.randrange(3) :] + ["中𠀀"] + r.choice(items).split()))
    docs = make(spark, texts + [items[7]] * 30 + ["", None]).selectExpr("*", "'x' AS h1", "1 AS _spread", "2 AS item_id")
    bench = spark.createDataFrame([(f"i{k % 55}", t) for k, t in enumerate(items)] + [(None, "x"), ("n", None)], "item_id string, text string")
    rows = lambda df: sorted((x.doc_id, x.h1, x._spread, x.contaminated, tuple(x.overlaps)) for x in df.collect())
    want = rows(decontam.decontaminate(docs, bench))
    monkeypatch.setattr(decontam, "BLOCK_WORDS", 0)
    monkeypatch.setattr(common, "SMALL_ROWS", small)
    assert rows(decontam.decontaminate(docs, bench)) == want and sum(x[3] for x in want) > 30
    # against all diagonals by brute force: what is flagged meets the rule, and whole items are never missed
    for i, _, _, _, found in want[:80]:
        h = decontam._words([texts[i]])[0]
        by = {o.item_id: o.n_equal for o in found}
        for k, t in enumerate(items[:55]):
            w = decontam._words([t])[0]
            x = decontam.best(h, w, range(-len(w), len(h)), decontam.Rule())
            if f"i{k}" in by and k + 55 >= len(items):
                assert x and by[f"i{k}"] <= x[2]
            if len(w) >= 5 and f" {t} " in f" {texts[i]} ":
                assert by[f"i{k}"] >= len(w)


def test_decontamination_blocks_and_odd(spark, odd, monkeypatch):
    monkeypatch.setattr(decontam, "BLOCK_WORDS", 10)
    bench = spark.createDataFrame(list(enumerate(ITEMS)), "item_id long, text string")
    got = {r.doc_id: r.contaminated for r in decontam.decontaminate(make(spark, [ITEMS[0], ITEMS[2], "no"]), bench).collect()}
    assert got == {0: True, 1: True, 2: False}
    out = decontam.decontaminate(odd, bench)
    assert out.count() == len(ODD) + 2 and out.where("contaminated").count() == 0
    assert decontam.decontaminate(odd, bench.limit(0)).where("contaminated").count() == 0


def meets(same, whole):
    """By brute force: does a stretch of equal and other words meet the rule?"""
    n = len(same)
    spans = [(sum(same[i:j]), j - i) for i in range(n) for j in range(i + 1, n + 1)]
    return max((k for k, length in spans if 5 * k >= 4 * length and (k >= 13 or 5 * k >= 4 * whole)), default=0)


def test_any_stretch_of_a_diagonal_counts():
    r, item = random.Random(9), [f"w{i}" for i in range(40)]
    flags = [[1] * 8 + [0] * 3 + [1] * 5, [1] * 12 + [0] * 3, [1] * 5 + [0] + [1] * 5 + [0] + [1] * 4]
    for n in (15, 20, 38, 40):
        flags += [[int(r.random() < share) for _ in range(n)] for share in (0.6, 0.75, 0.8, 0.85, 0.95) for _ in range(40)]
    for same in flags:
        words = item[: len(same)]
        w = decontam._words([" ".join(words)])[0]
        h = decontam._words(["p p " + " ".join(w if s else "other" for w, s in zip(words, same)) + " z"])[0]
        found = decontam.verify(h, w, 2, decontam.Rule())
        assert (found[2] if found else 0) == meets(same, len(same)), same


def test_interrupted_passages_are_flagged(spark):
    words = [f"k{j}" for j in range(16)]
    bench = spark.createDataFrame([(0, " ".join(words))], "item_id long, text string")
    broken = words[:8] + ["a", "b", "c"] + words[11:]
    text = "before it " + " ".join(broken) + " after it"
    assert decontam.decontaminate(make(spark, [text]), bench).where("contaminated").count() == 1


def test_stored_tables_leave_no_garbage_in_the_driver(spark):
    """plans, metrics and broadcasts of steps that are over do not fill the driver's heap."""
    bean = spark.sparkContext._jvm.java.lang.management.ManagementFactory
    collections = lambda: sum(b.getCollectionCount() for b in bean.getGarbageCollectorMXBeans() if b.getName() in ("G1 Old Generation", "MarkSweepCompact", "PS MarkSweep"))
    before = collections()
    assert common.materialise(spark.range(10), "some").count() == 10
    assert collections() > before
