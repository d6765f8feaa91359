"""Byte-level BPE: encoding, decoding, offsets and token counts of sections, over Arrow batches.

A rank file gives the vocabulary; all ways to build a token from two others become merges in rank order, which is
what a merge list needs to act like the ranks. Each match of the split pattern is encoded separately by the
tokenizers library; matches that came before are looked up in a bounded memory of the worker. Byte offsets of the
tokens map to characters by counting lead bytes, so a token that starts inside a character has that character's
place. Decoding joins the tokens' bytes before it reads characters, so split characters come back whole.

Nulls: a null text counts as empty and has no tokens; a null id list decodes to no bytes. Any text is encoded
whole. Columns with one of the new names are replaced.
"""

from __future__ import annotations

import base64
import hashlib
import os
import re
from itertools import chain

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import held, texts_of, with_arrow

#: Each task has one core; the library's own threads would contend for it.
os.environ.setdefault("TOKENIZERS_PARALLELISM", "false")

#: Matches that a worker remembers, and the longest that it remembers.
MEMORY, LONGEST = 300_000, 48


def byte_characters() -> list[str]:
    """The printable character that stands for each byte in byte-level vocabularies."""
    shown = {*range(0x21, 0x7F), *range(0xA1, 0xAD), *range(0xAE, 0x100)}
    spare = iter(range(0x100, 0x200))
    return [chr(b) if b in shown else chr(next(spare)) for b in range(256)]


def read_ranks(path: str) -> dict[bytes, int]:
    with open(path, "rb") as f:
        return {base64.b64decode(token): int(rank) for token, rank in (line.split() for line in f if line.strip())}


def merges_of(ranks: dict[bytes, int]) -> list[tuple[bytes, bytes]]:
    """Every pair of tokens that makes a token, by the rank of what it makes, then by the ranks of the two."""
    found = []
    for token, rank in ranks.items():
        for cut in range(1, len(token)):
            a, b = token[:cut], token[cut:]
            if a in ranks and b in ranks:
                found.append((rank, ranks[a], ranks[b], a, b))
    return [(a, b) for *_, a, b in sorted(found)]


def _members(kind: str) -> set[str]:
    """The characters of a Unicode class in the version that tiktoken has."""
    import tiktoken

    alphabet = "".join(map(chr, chain(range(0xD800), range(0xE000, 0x110000))))
    one = tiktoken.Encoding("class", pat_str=kind, mergeable_ranks={bytes([i]): i for i in range(256)}, special_tokens={})
    return set(one.decode_bytes(one.encode_ordinary(alphabet)).decode())


def _as_class(chars: set[str], below: int) -> str:
    points, spans = sorted(p for p in map(ord, chars) if p < below), []
    for p in points:
        if spans and spans[-1][1] == p - 1:
            spans[-1][1] = p
        else:
            spans.append([p, p])
    return "".join(f"\\U{a:08x}-\\U{b:08x}" for a, b in spans)


#: A narrow alphabet makes a class one small bitmap.
ALPHABETS = (0x100, 0x10000, 0x110000)


def compile_pattern(pattern: str) -> list[re.Pattern]:
    """The split pattern for the standard library, its Unicode classes written out; one for each of ``ALPHABETS``."""
    members = {k: _members(k) for k in (r"\p{L}", r"\p{N}", r"\s")}
    return [_written_out(pattern, {k: _as_class(m, below) for k, m in members.items()}) for below in ALPHABETS]


def _written_out(pattern: str, inside: dict[str, str]) -> re.Pattern:
    out, i, in_set = [], 0, False
    while i < len(pattern):
        for k in (r"\p{L}", r"\p{N}", r"\s", r"\S"):
            if pattern.startswith(k, i):
                body = inside.get(k.replace("S", "s"))
                out.append(body if in_set else f"[{'^' if k == r'\S' else ''}{body}]")
                i += len(k)
                break
        else:
            in_set = pattern[i] == "[" or in_set and pattern[i] != "]"
            out.append(pattern[i])
            i += 1
    return re.compile("".join(out))


class ByteBpe:
    """A byte-level BPE tokenizer from a rank file."""

    def __init__(self, path: str, pattern: str):
        from tokenizers import Tokenizer, models, pre_tokenizers

        ranks, shown = read_ranks(path), byte_characters()
        text = lambda token: "".join(shown[b] for b in token)
        model = models.BPE(
            vocab={text(t): r for t, r in ranks.items()}, merges=[(text(a), text(b)) for a, b in merges_of(ranks)],
            ignore_merges=True,
        )
        self.tokenizer = Tokenizer(model)
        self._shown = dict(enumerate(shown))
        self.tokenizer.pre_tokenizer = pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)
        self._latin, self._plane, self._any = compile_pattern(pattern)
        byte_of = {c: b for b, c in enumerate(shown)}
        self.token_bytes: list[bytes] = [b""] * (max(ranks.values()) + 1)
        for token, rank in self.tokenizer.get_vocab().items():
            self.token_bytes[rank] = bytes(byte_of[c] for c in token)
        self.token_length = np.array([len(t) for t in self.token_bytes], np.int64)
        self.decimal = [str(i) for i in range(len(self.token_bytes))]
        self._known: dict[str, tuple[int, ...]] = {}

    def split(self, text: str) -> list[str]:
        """The matches of the pattern."""
        try:
            text.encode("latin-1")
            return self._latin.findall(text)
        except UnicodeEncodeError:
            return (self._plane if len(text.encode("utf-16-le")) == 2 * len(text) else self._any).findall(text)

    def _piece(self, piece: str) -> tuple[int, ...]:
        shown = piece.encode().decode("latin-1").translate(self._shown)
        return tuple(t.id for t in self.tokenizer.model.tokenize(shown))

    def encode(self, text: str) -> list[int]:
        """The ids of a whole text, without special tokens."""
        known, pieces = self._known, self.split(text)
        if len(known) > MEMORY:
            known.clear()
        new = set(pieces).difference(known)
        for p in new:
            known[p] = self._piece(p)
        ids = list(chain.from_iterable(map(known.__getitem__, pieces)))
        for p in new:
            if len(p) > LONGEST:
                del known[p]
        return ids

    def decode(self, ids) -> bytes:
        return b"".join(map(self.token_bytes.__getitem__, ids))

    def spans(self, body: bytes, ids) -> tuple[np.ndarray, np.ndarray]:
        """First character of each token, and the character after its last."""
        lead = np.cumsum((np.frombuffer(body, np.uint8) & 0xC0) != 0x80)
        ends = np.cumsum(self.token_length[np.asarray(ids, np.int64)]) if len(ids) else np.zeros(0, np.int64)
        starts = np.concatenate([[0], ends[:-1]]).astype(np.int64) if len(ids) else ends
        return (lead[starts] - 1, lead[ends - 1]) if len(ids) else (starts, ends)


def load(path: str, pattern: str) -> ByteBpe:
    """The tokenizer of a worker process, built once for the tasks of a stage."""
    return held(("bpe", path, pattern), lambda: ByteBpe(path, pattern))


#: Columns that ``encode`` can add.
COLUMNS = {
    "ids": "array<int>", "starts": "array<int>", "ends": "array<int>", "n_tokens": "bigint", "ids_sha256": "string",
    "decoded": "binary", "decoded_sha256": "string",
}


def encode(docs: DataFrame, path: str, pattern: str, *, text: str = "text", columns=("ids", "starts", "ends")) -> DataFrame:
    """Adds the wanted ones of ``COLUMNS``; the last two come from decoding the ids again."""
    columns = list(columns)
    arrow = {"ids": pa.list_(pa.int32()), "starts": pa.list_(pa.int32()), "ends": pa.list_(pa.int32()), "n_tokens": pa.int64(), "ids_sha256": pa.string(), "decoded": pa.binary(), "decoded_sha256": pa.string()}

    def work(batch):
        bpe, out = load(path, pattern), {c: [] for c in columns}
        for body in texts_of(batch, text):
            ids = bpe.encode(body) if body else []
            if "ids" in out:
                out["ids"].append(np.asarray(ids, np.int32))
            if "starts" in out or "ends" in out:
                first, last = bpe.spans((body or "").encode(), ids)
                for c, x in (("starts", first), ("ends", last)):
                    if c in out:
                        out[c].append(x.astype(np.int32))
            if "n_tokens" in out:
                out["n_tokens"].append(len(ids))
            if "ids_sha256" in out:
                out["ids_sha256"].append(hashlib.sha256(",".join(map(bpe.decimal.__getitem__, ids)).encode()).hexdigest())
            if "decoded" in out or "decoded_sha256" in out:
                again = bpe.decode(ids)
                if "decoded" in out:
                    out["decoded"].append(again)
                if "decoded_sha256" in out:
                    out["decoded_sha256"].append(hashlib.sha256(again).hexdigest())
        return [pa.array(out[c], arrow[c]) for c in columns]

    return with_arrow(docs, [(c, COLUMNS[c]) for c in columns], work)


def decode(encoded: DataFrame, path: str, pattern: str, *, ids: str = "ids") -> DataFrame:
    """Adds decoded (bytes), decoded_text (bad bytes replaced) and token_texts.

    token_texts has the characters that each token completes: a character that several tokens share is in the last.
    """
    import codecs

    def work(batch):
        bpe, raw, text, parts = load(path, pattern), [], [], []
        for row in batch.column(batch.schema.get_field_index(ids)).to_pylist():
            row = [i for i in row or [] if i is not None]
            raw.append(bpe.decode(row))
            text.append(raw[-1].decode("utf-8", "replace"))
            reader = codecs.getincrementaldecoder("utf-8")("replace")
            parts.append([reader.decode(bpe.token_bytes[i], k == len(row) - 1) for k, i in enumerate(row)])
        return [pa.array(raw, pa.binary()), pa.array(text, pa.string()), pa.array(parts, pa.list_(pa.string()))]

    return with_arrow(encoded, [("decoded", "binary"), ("decoded_text", "string"), ("token_texts", "array<string>")], work)


#: Who gets a token that crosses a section's end: the section of its first character, that of its last one, or the
#: one with most of its characters (the earlier of equals).
RULES = ("first", "last", "most")


def attribute(starts, ends, first, last, rule: str = "first") -> tuple[np.ndarray, np.ndarray]:
    """Interval join of token spans with the sorted, disjoint sections [first, last).

    Gives for each section the tokens it gets and those of them that leave it; the last element counts the tokens
    that no section gets. An empty token span counts as its first character.
    """
    n = len(first)
    if n == 0:
        return np.array([len(starts)]), np.array([0])
    first, last, ends = np.asarray(first), np.asarray(last), np.maximum(ends, starts + 1)

    def at(point):
        k = np.searchsorted(first, point, "right") - 1
        return np.where((k >= 0) & (point < last[np.maximum(k, 0)]), k, n)

    a, b = at(starts), at(ends - 1)
    home = a if rule == "first" else b
    if rule == "most":
        home = a.copy()
        for i in np.flatnonzero(a != b):
            lo, hi = np.searchsorted(last, starts[i], "right"), np.searchsorted(first, ends[i], "left")
            if lo < hi:
                home[i] = lo + int(np.argmax([min(last[k], ends[i]) - max(first[k], starts[i]) for k in range(lo, hi)]))
    crosses = (home < n) & ((starts < first[np.minimum(home, n - 1)]) | (ends > last[np.minimum(home, n - 1)]))
    return np.bincount(home, minlength=n + 1), np.bincount(home[crosses], minlength=n + 1)


def lines_of(body: str) -> list[int]:
    """First characters of a text's lines; each line ends after its line feed. An empty text has no line."""
    cut = [m.end() for m in re.finditer("\n", body)]
    return [0, *(c for c in cut if c < len(body))] if body else []


def section_counts(docs: DataFrame, path: str, pattern: str, *, text: str = "text", sections: str | None = None, rule: str = "first") -> DataFrame:
    """One row for each section of each text: section, char_start, char_end, n_tokens, n_crossing.

    ``sections`` names an array<struct<start int, end int>> column of disjoint character spans; without it the lines
    are the sections. The text is encoded once, whole. Section -1 counts tokens that no section gets, if there are
    any; a text without tokens and sections gets one row with section null and no tokens. Other columns are kept.
    """
    if rule not in RULES:
        raise ValueError(f"rule must be one of {RULES}")

    def work(batch):
        bpe, rows = load(path, pattern), []
        given = batch.column(batch.schema.get_field_index(sections)).to_pylist() if sections else None
        for r, body in enumerate(texts_of(batch, text)):
            body = body or ""
            ids = bpe.encode(body) if body else []
            starts, ends = bpe.spans(body.encode(), ids)
            if given is None:
                first = lines_of(body)
                last = [*first[1:], len(body)] if first else []
                order = range(len(first))
            else:
                spans = [(s["start"], s["end"]) for s in given[r] or [] if s and s["start"] is not None and s["end"] is not None]
                order = sorted(range(len(spans)), key=spans.__getitem__)
                first, last = [spans[i][0] for i in order], [spans[i][1] for i in order]
            got, over = attribute(starts, ends, first, last, rule)
            out = [{"section": int(k), "char_start": int(a), "char_end": int(b), "n_tokens": int(n), "n_crossing": int(c)} for k, a, b, n, c in zip(order, first, last, got, over)]
            if got[-1]:
                out.append({"section": -1, "char_start": None, "char_end": None, "n_tokens": int(got[-1]), "n_crossing": 0})
            rows.append(out)
        kind = pa.list_(pa.struct([("section", pa.int32()), ("char_start", pa.int32()), ("char_end", pa.int32()), ("n_tokens", pa.int64()), ("n_crossing", pa.int64())]))
        return [pa.array(rows, kind)]

    made = ("section", "char_start", "char_end", "n_tokens", "n_crossing")
    kind = "array<struct<section:int,char_start:int,char_end:int,n_tokens:bigint,n_crossing:bigint>>"
    counted = with_arrow(docs, [("_sections", kind)], work)
    kept = [c for c in docs.columns if c not in (*made, text)]
    rows = counted.select(*kept, F.explode_outer("_sections").alias("_s"))
    return rows.select(*kept, *(F.col(f"_s.{c}").alias(c) if c not in ("n_tokens", "n_crossing") else F.coalesce(F.col(f"_s.{c}"), F.lit(0)).alias(c) for c in made))
