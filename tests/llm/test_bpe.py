import base64
import hashlib
import random

from nbrmine import _tokenizer_assets
import pytest
import tiktoken
from nbrmine.llm import bpe
from tokenizers import Regex, Tokenizer, models, pre_tokenizers

from .conftest import ODD, make

PATH, PATTERN = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN
MIX = ["a", "aa", "ab", " ", "  ", "\n", "'s", "1", "é", "ü", "　", "😀", "中", "日", "ل", "\x1c", "\x85", "!", "##", "x" * 5, "the", "\t"]


@pytest.fixture(scope="module")
def reference():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(PATH, "rb"))}
    return tiktoken.Encoding("own", pat_str=PATTERN, mergeable_ranks=ranks, special_tokens={})


@pytest.fixture(scope="module")
def own():
    return bpe.load(PATH, PATTERN)


def samples():
    r = random.Random(3)
    return ["".join(r.choice(MIX) for _ in range(r.randrange(30))) for _ in range(2000)] + ["".join(chr(r.choice([r.randrange(0x3000), r.randrange(0xD800), r.randrange(0xE000, 0x110000)])) for _ in range(20)) for _ in range(500)]


def test_ids_are_those_of_the_rank_file(reference, own):
    for t in samples() + [t or "" for t in ODD]:
        ids = own.encode(t)
        assert ids == reference.encode_ordinary(t)
        assert own.decode(ids) == t.encode()


def test_offsets_are_those_of_the_library(own):
    shown = bpe.byte_characters()
    ranks = bpe.read_ranks(PATH)
    text = lambda t: "".join(shown[b] for b in t)
    whole = Tokenizer(models.BPE(vocab={text(t): r for t, r in ranks.items()}, merges=[(text(a), text(b)) for a, b in bpe.merges_of(ranks)], ignore_merges=True))
    whole.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.Split(Regex(PATTERN), "isolated"), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
    for t in ["Hello wörld 中文 😀!", "  a\n b", "naïve café's 123"]:
        e = whole.encode(t, add_special_tokens=False)
        first, last = own.spans(t.encode(), e.ids)
        assert e.ids == own.encode(t) and list(zip(first, last)) == e.offsets


def test_encode_and_decode_tables(spark, odd, reference):
    rows = bpe.encode(odd, PATH, PATTERN, columns=tuple(bpe.COLUMNS)).collect()
    assert len(rows) == len(ODD) + 2
    for r in rows:
        ids = reference.encode_ordinary(r.text or "")
        assert list(r.ids) == ids and r.n_tokens == len(ids) and bytes(r.decoded) == (r.text or "").encode()
        assert r.ids_sha256 == hashlib.sha256(",".join(map(str, ids)).encode()).hexdigest() and len(r.starts) == len(r.ends) == len(ids)
    back = bpe.decode(bpe.encode(make(spark, ["😀é", None]), PATH, PATTERN, columns=("ids",)), PATH, PATTERN).orderBy("doc_id").collect()
    assert back[0].decoded_text == "😀é" and "".join(back[0].token_texts) == "😀é" and len(back[0].token_texts) == len(back[0].ids) and back[1].decoded_text == ""
    assert bpe.encode(odd.limit(0), PATH, PATTERN).count() == 0


def test_attribution_rules():
    import numpy as np

    starts, ends = np.array([0, 2, 5, 9]), np.array([2, 5, 9, 11])
    first, last = [0, 4, 10], [4, 8, 12]
    assert [x.tolist() for x in bpe.attribute(starts, ends, first, last, "first")] == [[2, 1, 0, 1], [1, 1, 0, 0]]
    assert bpe.attribute(starts, ends, first, last, "last")[0].tolist() == [1, 1, 1, 1]
    assert bpe.attribute(starts, ends, first, last, "most")[0].tolist() == [2, 1, 1, 0]
    assert bpe.attribute(starts, ends, [], [])[0].tolist() == [4]


def test_section_counts_add_up(spark, odd, own):
    rows = bpe.section_counts(odd, PATH, PATTERN).collect()
    total = {}
    for r in rows:
        total[r.doc_id] = total.get(r.doc_id, 0) + r.n_tokens
    for i, t in enumerate(ODD):
        assert total[i] == len(own.encode(t or "")) * (2 if i == 3 else 1)
    for rule in bpe.RULES:
        assert bpe.section_counts(make(spark, ["ab\ncd\n\nef", "x y"]), PATH, PATTERN, rule=rule).groupBy().sum("n_tokens").first()[0] == len(own.encode("ab\ncd\n\nef")) + 2
    given = make(spark, ["hello big world"]).selectExpr("*", "array(named_struct('start', 5, 'end', 9)) AS spans")
    got = {r.section: r.n_tokens for r in bpe.section_counts(given, PATH, PATTERN, sections="spans").collect()}
    assert sum(got.values()) == len(own.encode("hello big world")) and got[0] == 1 and -1 in got
    with pytest.raises(ValueError):
        bpe.section_counts(given, PATH, PATTERN, rule="none")
