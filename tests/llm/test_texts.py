"""Language, quality, scores, shards, pseudonyms and pages."""

import collections
import math
import random
import zlib

import duckdb
import numpy as np
import pytest
from nbrmine.llm import langid, lattice, pii, quality, sharding, template
from nbrmine.llm.queries import ORACLES
from pyspark.sql import functions as F

from .conftest import ODD, make

LANGS = {"en": "the of and to in that is was he for it with as his on be at by", "de": "der die und den von zu das mit sich des auf für ist im dem nicht ein", "fr": "de la le et les des en un du une que est pour qui dans au par"}


def written(lang, n, seed):
    r = random.Random(f"{lang}{seed}")
    return " ".join(r.choice(LANGS[lang].split()) for _ in range(n))


def phrases_of(text, body):
    """Longest matches from left to right, in the plain way."""
    n, i = 0, 0
    while i < len(text):
        k = 1
        while i + k <= len(text) and text[i : i + k] in body:
            k += 1
        i += max(1, k - 1)
        n += 1
    return n


@pytest.mark.parametrize("at_once", (4_000_000, 900))
def test_phrases_are_longest_matches(monkeypatch, at_once):
    monkeypatch.setattr(langid, "AT_ONCE", at_once)
    r = random.Random(1)
    samples = langid.Samples(tuple((k, " " + "".join(r.choice(kind) for _ in range(300)) + " ") for k, kind in (("x", "abc "), ("y", "abc "), ("z", "aab"))))
    parser = langid.Parser(samples)
    texts = ["".join(r.choice("abcd ") for _ in range(r.randrange(1, 1900))) for _ in range(30)]
    texts += ["a" * 1500, "ab" * 900, "d" * 800, "a", samples.texts[0][1] * 6]  # parses that never meet, letters that all languages lack
    texts = [langid.normalise(t) for t in texts]
    for text in texts:
        got = parser.phrases([parser.symbols(text)])[:, 0]
        assert list(got) == [phrases_of(text, body) for _, body in samples.texts]
    together = parser.phrases([parser.symbols(t) for t in texts])
    assert together.T.tolist() == [[phrases_of(t, body) for _, body in samples.texts] for t in texts]


def test_a_small_sample_is_no_handicap_by_itself():
    """The measure is phrases times the bits of a place in the sample, and the least one wins."""
    long, short = " " + "the cat sat on the mat " * 40, " the dog ran "
    parser = langid.Parser(langid.Samples((("a", long), ("b", short))))
    counts = parser.phrases([parser.symbols("the dog ran")])[:, 0]
    assert counts[1] < counts[0] and parser.cost[1] < parser.cost[0]
    assert parser.predict(["the dog ran", None, "1 2"])[0] == ["b", "und", "und"]


def test_language_id(spark, odd):
    texts = [written(lang, 40, i) for lang in LANGS for i in range(20)]
    langs = [lang for lang in LANGS for _ in range(20)]
    docs = make(spark, texts, langs)
    samples = langid.learn(docs, F.col("doc_id") % 2 == 0)
    got = langid.identify(docs.where("doc_id % 2 = 1"), samples).collect()
    assert sum(r.lang == r.lang_pred for r in got) >= len(got) - 1 and all(0 <= r.score <= 1 for r in got)
    by = {r.doc_id: r for r in langid.identify(odd, samples).collect()}
    assert by[0].lang_pred == by[1].lang_pred == by[5].lang_pred == "und" and by[0].score == 0 and by[7].lang_pred in LANGS
    none = langid.learn(docs, F.lit(False))
    assert {r.lang_pred for r in langid.identify(docs, none).collect()} == {"und"}
    assert langid.identify(odd.limit(0), samples).count() == 0


def test_quality_rules_match_sql(spark, odd):
    r = random.Random(5)
    texts = ODD + [" ".join(r.choice("abc") for _ in range(r.randrange(200))) + "\n" + "\n".join(r.choice(["x y", " ", "z"]) for _ in range(9)) for _ in range(40)]
    docs = make(spark, texts)
    book = quality.ledger(quality.measure(docs))
    con = duckdb.connect()
    con.register("documents", docs.toPandas())
    want = con.execute(ORACLES["op7_quality_rules"]).fetchall()
    columns = [d[0] for d in con.description]
    got = quality.verdict(book, quality.POLICIES["v1"]).select(*columns).collect()
    key = lambda x: x[0]
    assert sorted((tuple(x) for x in got), key=key) == sorted(want, key=key)
    assert quality.verdict(quality.ledger(quality.measure(odd)), quality.BASE).count() == len(ODD) + 2
    table = {x.rule: x for x in quality.ablation(book, quality.POLICIES["v1"]).collect()}
    rows = book.select("fail_bits").collect()
    for rule, x in table.items():
        bit = 1 << quality.BIT[rule]
        assert x.n_failed == sum(bool(b.fail_bits & bit) for b in rows) and x.n_failed_alone == sum(b.fail_bits == bit for b in rows)
        assert x.n_kept == sum(b.fail_bits == 0 for b in rows) and x.n_kept_without == sum(b.fail_bits in (0, bit) for b in rows)


def test_long_texts_take_the_paired_path(spark, monkeypatch):
    monkeypatch.setattr(quality, "_POS", 7)
    text = "coalesce(cast(text as string), '')"
    docs = make(spark, ["a b c d a b c e f g h i j", "a b c"])
    repeated = quality._REPEATED.replace("2097151", "7")
    words = f"transform(array(split({text}, ' ')), w -> {repeated})[0]"
    assert [r[0] for r in docs.orderBy("doc_id").select(F.expr(words)).collect()] == [6, 0]


VOCAB = lattice.Vocabulary(__import__("nbrmine._tokenizer_assets", fromlist=["path"]).path("piece_bpe_32k.model"))


@pytest.mark.parametrize("copies", (1, 20))
def test_lattice_sums_all_segmentations(copies):
    """Probabilities and expected counts against all segmentations, for few words and for many of one length."""
    sp = VOCAB.load()
    pieces = lattice.Pieces(sp)
    model = lattice.Lattice(pieces)
    assert math.fsum(np.exp(model.log[:-1])) == pytest.approx(1.0)
    order = sorted((i for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i))), key=lambda i: (-sp.get_score(i), i))
    of = {sp.id_to_piece(i): k for k, i in enumerate(order) if not sp.is_byte(i)}
    byte = {int(sp.id_to_piece(i)[3:-1], 16): k for k, i in enumerate(order) if sp.is_byte(i)}

    def ways(rest):
        """(pieces, weight) of every segmentation."""
        if not rest:
            yield [], 1.0
        for n in range(1, len(rest) + 1):
            used = [of[rest[:n]]] if rest[:n] in of else [byte[b] for b in rest.encode()[: len(rest[0].encode())]] if n == 1 else None
            for more, p in ways(rest[n:]) if used else ():
                yield used + more, p * math.exp(sum(model.log[k] for k in used))

    words = ["the", "nothing", "caté", "中x", "", "zzzz\u2603q"]
    want = collections.Counter()
    for w, got in zip(words, model.log_probabilities(words * copies)):
        found = list(ways(lattice.MARK + w))
        total = math.fsum(p for _, p in found)
        assert got == pytest.approx(math.log(total))
        for used, p in found:
            for k in used:
                want[k] += copies * p / total
    expected = model.expected(words * copies)
    assert {k: pytest.approx(v) for k, v in want.items()} == {int(k): expected[k] for k in np.flatnonzero(expected)}


def test_word_probabilities_add_up():
    """Words with an arc and words without one share the whole probability."""
    pieces = lattice.Pieces(VOCAB.load())
    model = lattice.Model(10, 4, 2, 0.4, np.zeros(len(pieces.prior)))
    plain = lattice.Lattice(pieces, model.pieces)
    words, counts = [b"the", b"of", b"and", b"xyzzy", b"other"], np.array([4, 3, 2, 1, 0])
    p = 10 ** model.scores(plain, words, counts)
    q = np.exp(plain.log_probabilities([w.decode() for w in words]))
    known = sum(max(c - 0.4, 0) / 10 for c in counts)
    assert p.sum() / (1 - 10**model.end) == pytest.approx(known + (1 - known) * q.sum())


def test_scores(spark, odd, monkeypatch):
    monkeypatch.setattr(lattice, "HEAD", 3)
    texts = ["the cat the dog", "The bird", None, "", "unseen words here", "the cat"]
    docs = make(spark, texts)
    held = F.col("doc_id").isin(4, 5)
    got = {r.doc_id: r for r in lattice.score_texts(docs, ~held, held, VOCAB).collect()}
    counts = collections.Counter(w for t in texts[:4] for w in [*lattice.words_of(t), lattice.END])
    n, v = sum(counts.values()), len(counts)
    model = lattice.learn(lattice.count_words(docs, ~held, "text"), VOCAB)
    once, twice = (sum(c == k for w, c in counts.items() if w != lattice.END) for k in (1, 2))
    assert (model.n_words, model.n_distinct, model.n_ends, model.discount) == (n - 4, v - 1, 4, pytest.approx(min(0.95, max(0.05, once / (once + 2 * twice)))))
    pieces = lattice.Lattice(lattice.Pieces(VOCAB.load()), model.pieces)
    end = 4.5 / (n + 1)

    def score(w):
        whole = max(counts[w] - model.discount, 0) / model.n_words
        return math.log10((1 - end) * (whole + model.discount * model.n_distinct / model.n_words * math.exp(pieces.log_probabilities([w.decode()])[0])))

    for i, t in enumerate(texts):
        w = [*lattice.words_of(t), lattice.END]
        assert got[i].base_score == pytest.approx(sum(math.log10((counts[x] + 1) / (n + v + 1)) for x in w))
        assert got[i].score == pytest.approx(sum(map(score, w[:-1])) + math.log10(end))
        assert (got[i].n_tokens, got[i].n_known, got[i].train_tokens, got[i].held_out) == (len(w), sum(counts[x] > 0 for x in w), n, i > 3)
    assert lattice.score_texts(odd, F.lit(True), F.lit(False), VOCAB).count() == len(ODD) + 2
    assert lattice.score_texts(odd.limit(0), F.lit(True), F.lit(False), VOCAB).count() == 0
    assert {r.train_tokens for r in lattice.score_texts(docs, F.lit(False), F.lit(True), VOCAB).collect()} == {0}


def test_shards(spark, odd):
    r = random.Random(7)
    texts = ["copy " * 30] * 150 + ["t%d " % i * r.randrange(1, 60) for i in range(300)]
    got = sharding.histogram_shards(make(spark, texts), 8).collect()
    assert sorted(x.doc_id for x in got) == list(range(450))
    sums, slots = collections.Counter(), collections.defaultdict(list)
    for x in got:
        assert x.size == len(x.text.encode()) + 1 and x.text_crc32 == zlib.crc32(x.text.encode())
        sums[x.shard] += x.size
        slots[x.shard].append(x.slot)
    assert all(sorted(s) == list(range(len(s))) for s in slots.values()) and set(sums) == set(range(8))
    assert max(sums.values()) - min(sums.values()) <= 2 * max(x.size for x in got) + 0.03 * sum(sums.values()) / 8
    again = sharding.histogram_shards(make(spark, texts).repartition(7), 8).collect()
    assert {(x.doc_id, x.shard, x.slot) for x in got} == {(x.doc_id, x.shard, x.slot) for x in again}
    few = sharding.histogram_shards(odd, 16).collect()
    assert len(few) == len(ODD) + 2 and all(0 <= x.shard < 16 for x in few) and {x.size for x in few if x.text in (None, "")} == {1}
    assert sharding.histogram_shards(odd.limit(0), 16).count() == 0


def test_hot_cells_are_slotted_in_parts(spark):
    """A third of all rows equal in text and id: gapless slots, equal shards, whether one task numbers them or many."""
    texts = ["same " * 20] * 200 + [f"t{i} " * 9 for i in range(400)]
    docs = make(spark, texts, ids=[7] * 200 + list(range(100, 500))).repartition(5)
    got = {hot: sharding.histogram_shards(docs, 4, hot_rows=hot).collect() for hot in (50, 10**6)}
    for rows in got.values():
        slots = collections.defaultdict(list)
        for x in rows:
            slots[x.shard].append(x.slot)
        assert len(rows) == 600 and all(sorted(s) == list(range(len(s))) for s in slots.values())
    assert {(x.doc_id, x.shard) for x in got[50]} == {(x.doc_id, x.shard) for x in got[10**6]}


def test_shards_against_a_plain_sort(spark):
    """Rows in the order of the hashes, cut where the bytes of all rows before come nearest to equal shares."""
    r = random.Random(3)
    docs = make(spark, ["x" * r.randrange(400) for _ in range(700)])
    order = docs.select("doc_id", F.xxhash64("text").alias("k1"), F.xxhash64("doc_id", F.lit("id")).alias("k2"), (F.octet_length("text") + 1).alias("n")).collect()
    order.sort(key=lambda x: (x.k1 % 2**64, x.k2 % 2**64))
    total, below, ends = sum(x.n for x in order), 0, []
    for x in order:
        ends.append((x.doc_id, below, below + x.n))
        below += x.n
    got = {x.doc_id: x.shard for x in sharding.histogram_shards(docs, 5, parts=512, slack=0.0).collect()}
    shards = [got[i] for i, _, _ in ends]
    assert shards == sorted(shards)  # the shards are consecutive in the order
    for i, a, b in ends:  # and each row lies in the shard of its bytes, but for one cell at the border
        assert any(abs(p - got[i] * total / 5 - total / 10) <= total / 10 + total / (5 * 512) + 401 for p in (a, b))


def test_feistel():
    f = pii.Feistel(b"key")
    for m in (1, 2, 7, 1000):
        images = [f.encrypt(i, m) for i in range(m)]
        assert sorted(images) == list(range(m)) and [f.decrypt(y, m) for y in images] == list(range(m))
    assert f.encrypt(12345, 10**16) != pii.Feistel(b"other").encrypt(12345, 10**16) and f.decrypt(f.encrypt(12345, 10**30, b"t"), 10**30, b"t") == 12345


VALUES = ["+1 (436) 555-8670", "97.51.17.173", "und.34@mail7.example.com", "4845168114407329", "9807915762804490", "04dbebab91ab85687d33eeaaf9ac699e1188f962", "2024-02-29", "12.03.2001", "DE89 3704 0044 0532 0130 00", "123-45-6789", "4111 1111 1111 1111"]


def test_pseudonyms(spark, odd):
    p = pii.Pseudonyms(b"key")
    for v in VALUES:
        new, found = p.apply(f"see {v} and {v}.")
        assert len(found) == 2 and v not in new and new == f"see {new[4 : 4 + len(found) and new.index(' and ')]} and {new[4 : new.index(' and ')]}."
        shape = lambda s: "".join("9" if c.isdigit() else "a" if c.isalpha() else c for c in s)
        if not v[0].isdigit() or "." not in v:
            one = new[4 : new.index(" and ")]
            assert len(one) == len(v) and [c for c in shape(one) if c not in "9a"] == [c for c in shape(v) if c not in "9a"]
    card = p.apply("4845168114407329")[0]
    assert pii.luhn_valid("4111111111111111") and pii.luhn_valid(p.apply("4111111111111111")[0]) and card.isdigit()
    for clean in ("Version 2.0. in 1999", "300.1.1.1", "no digits", "2023-02-30", "page 12 of 345"):
        assert p.apply(clean) == (clean, [])
    docs = make(spark, ["a 97.51.17.173", "b 97.51.17.173 c", None])
    got = pii.pseudonymise(docs, b"key").orderBy("doc_id").collect()
    assert got[0].text[2:] == got[1].text[2:-2] != "97.51.17.173" and got[2].text is None and got[0].pii[0].kind == "ip"
    assert pii.pseudonymise(odd, b"key").count() == len(ODD) + 2 and pii.pseudonymise(odd.limit(0), b"key").count() == 0


def test_date_forms_are_bijections():
    """Numbers and dates of every written form, one to one; and equal strings only come from equal strings."""
    for order in ("ymd", "dmy", "any"):
        for widths in ((2, 2), (1, 1), (1, 2), (2, 1)):
            form = pii.DateForm(order, widths)
            dates = [form.date(i) for i in range(form.size)]
            assert len(set(dates)) == form.size and all(form.number(*d) == i for i, d in enumerate(dates))
    assert pii.DateForm("dmy", (2, 2)).size == pii.DateForm("ymd", (2, 2)).size == 146_097  # the days of 400 years
    p, back = pii.Pseudonyms(b"key"), pii.Pseudonyms(b"key", invert=True)
    for write in ("{d:02}/{m:02}/{y}", "{m:02}/{d:02}/{y}", "{d}/{m}/{y}", "{d}.{m}.{y}", "{y}-{m:02}-{d:02}", "{y}/{m:02}/{d:02}"):
        given = {write.format(y=y, m=m, d=d) for y in (1800, 1999, 2000, 2024, 2199) for m in range(1, 13) for d in (1, 9, 10, 12, 13, 28)}
        new = {v: p.apply(v)[0] for v in given}
        assert len(set(new.values())) == len(given) and all(len(v) == len(n) and back.apply(n)[0] == v for v, n in new.items())


def test_pseudonyms_can_be_inverted(spark):
    r = random.Random(11)
    p, back = pii.Pseudonyms(b"key"), pii.Pseudonyms(b"key", invert=True)
    values = VALUES + ["1.22.133.4", "010.2.0.255", "".join(r.choice("0123456789abcdef") for _ in range(24)) + "a1"]
    values += ["".join(r.choice("0123456789") for _ in range(n)) for n in (7, 9, 13, 16, 19, 25) for _ in range(40)]
    for v in values:
        new, found = p.apply(f"at {v} ,")
        assert len(found) == 1 and len(new) == len(v) + 5 and back.apply(new)[0] == f"at {v} ,", v
    docs = make(spark, ["call +1 (436) 555-8670 on 12/30/2199", None, ""])
    again = pii.pseudonymise(pii.pseudonymise(docs, b"key"), b"key", invert=True)
    assert {x.doc_id: x.text for x in again.collect()} == {x.doc_id: x.text for x in docs.collect()}


PAGE = "<html><head><title>t</title><style>p{}</style></head><body><nav><ul><li>Home</li></ul></nav><div class='ad'>Buy</div><article><h1>%s</h1><p>One &amp; <b>two</b>\n three<br>four<p>Five &eacute;<!-- x --><script>var a='</p>';</script></article><section class=comments><p>Nice</p></section><footer>&copy; me</footer></body></html>"
BARE = "<html><body><div>Welcome to the site</div><div class='sidebar'>side</div><p>%s</p><p>More of %s</p><div>All rights kept by us</div><div>Contact page</div></body></html>"


def test_pages(spark):
    rows = [(i, f"http://a.example/{i}", PAGE % f"Title {i}") for i in range(4)] + [(10 + i, f"http://B.example:80/{i}", BARE % (f"Story {i}", f"it {i}")) for i in range(6)]
    rows += [(20, None, None), (21, "x", ""), (22, "http://c.example/", "plain text"), (None, "http://c.example/2", "<p>unclosed <div>x"), (24, "http://d.example/", "<" * 50 + "a" + ">" * 3)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string").withColumn("text", F.lit("clash"))
    got = {r.page_id: r for r in template.extract(pages).collect()}
    assert len(got) == len(rows)
    assert got[1].text == "Title 1\n\nOne & two three four\n\nFive é" and got[1].n_chars == len(got[1].text)
    assert got[12].text == "Story 2\n\nMore of it 2"  # what all pages of the host have is template
    assert got[20].text == "" and got[20].n_chars == 0 and got[22].text == "plain text" and got[None].text == "unclosed\n\nx"
    assert template.extract(pages.limit(0)).count() == 0


def test_equal_pages_keep_their_text(spark):
    pages = spark.createDataFrame([(i, f"http://e.example/{i}", "<body><p>Only text</p></body>") for i in range(5)], "page_id long, url string, html string")
    assert {r.text for r in template.extract(pages).collect()} == {"Only text"}


INSIDE = "<body><article><h1>Head %d</h1><p>Read our terms before you go on</p><p>Text of story %d</p><p>All views are those of guests</p></article></body>"
CARD = "<body><article><p>See also %d</p></article><div>The long text of page %d is in a plain element</div><div>and its second part %d too</div></body>"


def test_template_decides_inside_articles(spark):
    rows = [(i, f"http://f.example/{i}", INSIDE % (i, i)) for i in range(5)] + [(10 + i, f"http://g.example/{i}", CARD % (i, i, i)) for i in range(5)]
    got = {r.page_id: r.text for r in template.extract(spark.createDataFrame(rows, "page_id long, url string, html string")).collect()}
    assert got[2] == "Head 2\n\nText of story 2"
    assert got[13] == "See also 3\n\nThe long text of page 3 is in a plain element\n\nand its second part 3 too"


def test_values_inside_failed_matches():
    p = pii.Pseudonyms(b"key")
    iban, card = "ES91 2100 0418 4502 0005 1332", "4111 1111 1111 1111"
    assert p.apply(iban)[1] == [("iban", 0, 29)]
    for text, kind, value in ((f"{iban} BIC", "iban", iban), (f"{iban.replace(' ', '')} BIC", "iban", iban.replace(" ", "")), (f"{iban} AND MORE TEXT", "iban", iban), (f"AB12 {iban}", "iban", iban), (f"ID42 {card}", "card", card), (f"BE68 5390 0754 7034 FOR {card}", "iban", "BE68 5390 0754 7034")):
        new, found = p.apply(text)
        at = text.index(value)
        assert (kind, at, at + len(value)) in found and value not in new, text
        assert all(new[a:b] != text[a:b] for _, a, b in found) and len(new) == len(text)
        if card in text:
            assert card not in new
    new, _ = p.apply(f"{iban} BIC")
    assert new[:-4] == p.apply(iban)[0] and new.endswith(" BIC")
    assert p.apply("AB12 CDEF GHIJ KLMN")[1] == [] and [k for k, _, _ in p.apply("ES91 2100 0418 4502 0005 1333 BIC")[1]] == ["card"]  # a long number


def test_repeated_rows_count_as_one_page(spark):
    rows = [(i, f"http://h.example/{i}", BARE % (f"Story {i}", f"it {i}")) for i in range(6)]
    pages = spark.createDataFrame(rows + rows + rows[:2], "page_id long, url string, html string")
    got = template.extract(pages).collect()
    assert len(got) == 14 and all(r.text == f"Story {r.page_id}\n\nMore of it {r.page_id}" for r in got)
    key = lambda r: (r.host, r.token)
    once = template.occurrences(spark.createDataFrame(rows, pages.schema))
    assert sorted(template.occurrences(pages).collect(), key=key) == sorted(once.collect(), key=key)


def test_classes_against_brute_force(spark):
    """Occurrence vectors, classes, their order, the frame and what nests in it, all in the plain way."""
    r = random.Random(8)
    parts = ["<p>Read more here</p>", "<ul><li>One</li><li>Two</li><li>Three</li></ul>", "<p>Call us</p><p>Mail us</p><p>Visit us</p>"]
    rows = []
    for h in range(3):
        for i in range(12):
            body = "".join(p for k, p in enumerate(parts) if (i + k) % (k + 2) < 2) + "".join(f"<p>word{r.randrange(40)}</p>" for _ in range(r.randrange(4)))
            rows.append((100 * h + i, f"http://h{h}.example/{i}", f"<body><h1>Site {h}</h1>{body}<div class=end>All rights</div></body>"))
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    want = set()
    for h in range(3):
        tokens = [template._tokens(html) for i, _, html in rows if i // 100 == h]
        vectors = {}
        for t in {t for page in tokens for t in page}:
            vectors.setdefault(tuple(page.get(t, (0, 0))[0] for page in tokens), []).append(t)
        found, most = [], max(sum(n > 0 for n in v) for v in vectors)
        for v, group in vectors.items():
            support = sum(n > 0 for n in v)
            if support >= template.LEAST_PAGES:
                at = sorted((min(page[t][1] for page in tokens if t in page), max(page[t][1] for page in tokens if t in page)) for t in group)
                often = support >= template.FRAME_SHARE * most
                valid = (len(group) >= template.LEAST_TOKENS or often) and all(a[1] <= b[1] for a, b in zip(at, at[1:]))
                found.append((len(group), support, valid, valid and often, min(a for a, _ in at), max(b for _, b in at)))
        first, last = min(x[4] for x in found if x[3]), max(x[5] for x in found if x[3])
        want |= {(f"h{h}.example", n, s, valid, frame, valid and not frame and lo >= first and hi <= last, k) for k, (n, s, valid, frame, lo, hi) in enumerate(sorted(found))}
    got = collections.defaultdict(list)
    for x in template.classes(template.occurrences(pages)).collect():
        got[x.host].append((x.n_tokens, x.support, x.valid, x.frame, x.nested))
    plain = collections.defaultdict(list)
    for host, *x, _ in want:
        plain[host].append(tuple(x))
    assert {h: sorted(v) for h, v in got.items()} == {h: sorted(v) for h, v in plain.items()}
    assert any(x[4] for v in got.values() for x in v) and any(x[3] for v in got.values() for x in v)


def test_the_template_decides_inside_and_outside_of_articles(spark, monkeypatch):
    """Repeated texts without any telling name go, wherever they are; without the template they would stay."""
    page = "<body><div>{top}</div><article><h1>Title {i}</h1><p>{story}</p><p>Read our rules before you write</p></article><div>{note}</div><div><p>Bye</p></div></body>"
    note = "".join(f"<p>Offer {k} of the week is here again and again, so come and see it</p>" for k in range(3))
    bare = "<body><div>Top of all pages</div><p>{story}</p><div>Bottom of all pages</div></body>"
    rows = [(i, f"http://a.example/{i}", page.format(i=i, top="A site about things", story=f"story {i} " * 3, note=note if i % 2 else f"<p>note {i}</p>")) for i in range(10)]
    rows += [(20 + i, f"http://b.example/{i}", bare.format(story=f"bare story {i}")) for i in range(5)]
    pages = spark.createDataFrame(rows, "page_id long, url string, html string")
    got = {x.page_id: x.text for x in template.extract(pages).collect()}
    assert got[1] == "Title 1\n\n" + ("story 1 " * 3).strip() and got[22] == "bare story 2"
    monkeypatch.setattr(template, "LEAST_PAGES", 10**6)  # no class, no template
    plain = {x.page_id: x.text for x in template.extract(pages).collect()}
    assert "Read our rules" in plain[1] and plain[22] == "Top of all pages\n\nbare story 2\n\nBottom of all pages"


def test_long_paths_stay_apart():
    deep = "".join(f"<div class=c{i}>" for i in range(200))
    a, b = template.parse(deep + "<p>x"), template.parse(deep.replace("c3>", "other>") + "<p>x")
    assert a[1][0].path != b[1][0].path and len(set(a[0])) == 201 and max(map(len, a[0])) <= 420
