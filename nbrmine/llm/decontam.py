"""Benchmark decontamination by spaced seeds.

A seed is a mask over consecutive words: words at its open places are hashed, the others ignored, so a hit survives
substitutions at ignored places. Windows of the benchmark under every mask are hashed into a table; the windows of
all training texts are looked up in it. Around each hit the benchmark item is laid over the text on the hit's
diagonal, and of the stretches in which at least ``share`` of the words are equal, one with the most equal words is
taken. A text is contaminated if that has at least ``least`` equal words, or ``share`` of the words of the whole
item; no other stretch of the diagonal can meet the rule then. Diagonals without a hit are not seen. Items that are
shorter than the masks have a solid mask of their own length, so they are found where all of their words are; items
of fewer than ``shortest`` words would meet by chance and are no passages. Words are runs of letters and digits,
lower-cased.

A benchmark of at most ``BLOCK_WORDS`` words goes to the executors whole, and the texts are scanned once. A larger one
stays a table: a bitmap of its seeds, of bounded size, is sent, windows of the texts that it lets pass are joined with
the seeds (each key dealt over several tasks), and the pairs of text and item that meet are joined with their words.
The results are equal.

Nulls and empty texts have no hits. Null benchmark texts and null item ids are skipped; an empty benchmark leaves all
texts clean, no text gives no row. Repeated rows get equal results, repeated items one overlap each. Columns of the
texts named overlaps or contaminated are replaced, all others stay as they are.
"""

from __future__ import annotations

from dataclasses import dataclass
from fractions import Fraction

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql.pandas.types import to_arrow_type

from . import hashing
from .common import give_back, parts, small, spread, store_for, texts_of, with_arrow

#: Open places of each mask. Three masks of weight 8 over 11 to 12 words; a solid one for short items.
MASKS = ((0, 1, 2, 4, 5, 7, 9, 10), (0, 2, 3, 5, 6, 8, 10, 11), (0, 1, 3, 4, 6, 9, 10, 11), (0, 1, 2, 3, 4, 5, 6, 7))
#: Words of the shortest mask; of a benchmark that is sent whole; characters hashed and pairs of windows made at once.
MASK_WORDS, BLOCK_WORDS, AT_ONCE, PAIRS_AT_ONCE = 8, 1_000_000, 1 << 20, 1 << 20
#: Bits of the bitmap of a larger benchmark at most (64 MB), and the parts in which it is made.
MOST_BITS, PARTS = 29, 64


@dataclass(frozen=True)
class Rule:
    least: int = 13
    share: float = 0.8
    shortest: int = 5

    @property
    def ratio(self) -> tuple[int, int]:
        """The share as whole numbers, so that it is compared exactly."""
        return Fraction(str(self.share)).as_integer_ratio()


_classes: list[np.ndarray] = []


def _words(texts: list[str]):
    """Word hashes of the joined texts, and the first word of each text (and the end)."""
    if not _classes:
        table = np.zeros(0x110000, bool)
        table[[p for p in range(0x110000) if not 0xD800 <= p < 0xE000 and chr(p).isalnum()]] = True
        _classes.append(table)
    lowered = [t.lower() for t in texts]
    points = np.frombuffer("\n".join(lowered).encode("utf-32-le", "replace"), np.uint32)
    h, starts, _ = hashing.words(points, _classes[0][points])
    ends = np.cumsum([len(t) + 1 for t in lowered])
    return h, np.concatenate([[0], np.searchsorted(starts, ends)])


def masks(rule: Rule) -> list[tuple[int, ...]]:
    """The masks, and solid ones for whole items that are shorter."""
    return [*MASKS, *(tuple(range(n)) for n in range(rule.shortest, MASK_WORDS))]


def seeds(words: np.ndarray, rule: Rule):
    """(mask number, hashes of the item's windows) of each mask that serves an item."""
    for m, mask in enumerate(masks(rule)):
        if len(words) >= MASK_WORDS if m < len(MASKS) else len(words) == len(mask):
            yield m, hashing.windows(words, mask)


def verify(h: np.ndarray, w: np.ndarray, diagonal: int, rule: Rule) -> tuple[int, int, int] | None:
    """Start, end and equal words of the best stretch that meets the rule, for an item laid over a text's words."""
    a, b = max(0, diagonal), min(len(h), diagonal + len(w))
    if a >= b:
        return None
    same = h[a:b] == w[a - diagonal : b - diagonal]
    num, den = rule.ratio
    gain = np.concatenate([[0], np.cumsum(np.where(same, den - num, -num))])
    equal = np.concatenate([[0], np.cumsum(same)])
    # the earliest start from which the words up to each end have the share: where the running minimum gets there
    starts = np.searchsorted(-np.minimum.accumulate(gain), -gain, "left")
    end = int(np.argmax(equal - equal[starts]))
    start, count = int(starts[end]), int(equal[end] - equal[starts[end]])
    if not count or not (count >= rule.least or den * count >= num * len(w)):
        return None
    return a + start + int(np.argmax(same[start:end])), a + end, count


def best(h: np.ndarray, w: np.ndarray, diagonals, rule: Rule) -> tuple[int, int, int] | None:
    """The stretch with the most equal words on any of the diagonals, the first one of equals."""
    found = [x for d in diagonals if (x := verify(h, w, d, rule))]
    return max(found, key=lambda x: (x[2], -x[0])) if found else None


class Index:
    """Word hashes of benchmark items and the sorted hashes of their windows under each mask."""

    def __init__(self, items: list[tuple], rule: Rule = Rule()):
        self.rule, self.ids, self.words = rule, [], []
        if items:
            h, bounds = _words([t for _, t in items])
            for k, (i, _) in enumerate(items):
                w = h[bounds[k] : bounds[k + 1]]
                if len(w) >= rule.shortest:
                    self.ids.append(i)
                    self.words.append(w)
        keys: dict[int, list] = {}
        for k, w in enumerate(self.words):
            for m, key in seeds(w, rule):
                keys.setdefault(m, []).append((key, np.full(len(key), k), np.arange(len(key))))
        self.tables = []
        for m, found in sorted(keys.items()):
            key, item, place = (np.concatenate(x) for x in zip(*found))
            order = np.argsort(key, kind="stable")
            self.tables.append((masks(rule)[m], key[order], item[order], place[order]))
        bits = max(16, int(np.ceil(np.log2(max(1, sum(len(t[1]) for t in self.tables))))) + 4)
        self.shift = np.uint64(64 - bits)
        self.filters = []
        for _, key, _, _ in self.tables:
            seen = np.zeros(1 << bits, bool)
            seen[(key >> self.shift).astype(np.int64)] = True
            self.filters.append(seen)

    def meetings(self, h: np.ndarray, bounds: np.ndarray) -> np.ndarray:
        """Rows (text, item, diagonal), each once, of the texts whose windows have a benchmark window's hash."""
        found = [np.zeros((0, 3), np.int64)]
        for (mask, key, item, place), seen in zip(self.tables, self.filters):
            windows = hashing.windows(h, mask)
            at = np.flatnonzero(seen[(windows >> self.shift).astype(np.int64)])
            lo, hi = np.searchsorted(key, windows[at], "left"), np.searchsorted(key, windows[at], "right")
            at, lo, n = at[hi > lo], lo[hi > lo], (hi - lo)[hi > lo]
            ends = np.cumsum(n)
            first = 0
            while first < len(at):  # a seed that many items share makes many pairs: they are folded part by part
                last = max(first + 1, int(np.searchsorted(ends, (ends[first - 1] if first else 0) + PAIRS_AT_ONCE, "right")))
                size = n[first:last]
                k = np.arange(int(size.sum())) - np.repeat(np.cumsum(size) - size, size) + np.repeat(lo[first:last], size)
                p = np.repeat(at[first:last], size)
                text = np.searchsorted(bounds, p, "right") - 1
                found.append(np.unique(np.stack([text, item[k], p - bounds[text] - place[k]], axis=1), axis=0))
                first = last
        return np.unique(np.concatenate(found), axis=0)

    def overlaps(self, h: np.ndarray, bounds: np.ndarray) -> dict[int, list[dict]]:
        """For each text the best stretch of each item that meets the rule."""
        out: dict[int, list[dict]] = {}
        rows = self.meetings(h, bounds)
        cuts = [0, *(np.flatnonzero((rows[1:, :2] != rows[:-1, :2]).any(axis=1)) + 1), len(rows)]
        for a, b in zip(cuts, cuts[1:]):
            if a == b:
                continue
            text, item = int(rows[a, 0]), int(rows[a, 1])
            x = best(h[bounds[text] : bounds[text + 1]], self.words[item], rows[a:b, 2].tolist(), self.rule)
            if x:
                out.setdefault(text, []).append({"item_id": self.ids[item], "first_word": x[0], "last_word": x[1], "n_equal": x[2]})
        return out


def _overlap_type(benchmark: DataFrame, item_id: str) -> tuple[str, pa.DataType]:
    kind = benchmark.schema[item_id].dataType
    fields = [("item_id", to_arrow_type(kind)), ("first_word", pa.int32()), ("last_word", pa.int32()), ("n_equal", pa.int32())]
    return f"array<struct<item_id:{kind.simpleString()},first_word:int,last_word:int,n_equal:int>>", pa.list_(pa.struct(fields))


def _scan(docs: DataFrame, index: Index, text: str, ddl: str, arrow: pa.DataType) -> DataFrame:
    sent = docs.sparkSession.sparkContext.broadcast(index)  # at most BLOCK_WORDS words

    def work(batch):
        texts = [t or "" for t in texts_of(batch, text)]
        out: list[list] = [[] for _ in texts]
        for group in hashing.groups(texts, AT_ONCE):
            h, bounds = _words([texts[i] for i in group])
            for j, found in sent.value.overlaps(h, bounds).items():
                out[group[j]] = found
        return [pa.array(out, arrow)]

    return with_arrow(docs, [("overlaps", ddl)], work)


def _bitmap(keys: DataFrame, bits: int) -> np.ndarray:
    """Which hashes occur, by their first ``bits`` bits; made in PARTS parts, of which the driver gets the bytes."""
    part = F.shiftrightunsigned("key", 64 - PARTS.bit_length() + 1)

    def run(batches):
        made: dict[int, np.ndarray] = {}
        for batch in batches:
            top = batch.column(0).to_numpy().view(np.uint64) >> np.uint64(64 - bits)
            size = (1 << bits) // PARTS
            for p in np.unique(top // np.uint64(size)).tolist():
                flags = made.setdefault(p, np.zeros(size, bool))
                flags[(top[top // np.uint64(size) == p] - np.uint64(p * size)).astype(np.int64)] = True
        yield pa.RecordBatch.from_arrays([pa.array(list(made), pa.int32()), pa.array([np.packbits(f, bitorder="little").tobytes() for f in made.values()], pa.binary())], names=["p", "bits"])

    out = np.zeros((PARTS, (1 << bits) // PARTS // 8), np.uint8)
    for r in keys.select("key").repartition(PARTS, part).mapInArrow(run, "p int, bits binary").collect():
        out[r.p] |= np.frombuffer(r.bits, np.uint8)
    return out.ravel()


def _joined(docs: DataFrame, items: DataFrame, rule: Rule, text: str, ddl: str, arrow: pa.DataType) -> DataFrame:
    """The overlaps by joins, for a benchmark of any size. Equal texts are one, known by two hashes."""
    store = store_for(docs)
    items = store(items.withColumn("item", F.monotonically_increasing_id()), "items")
    all_masks = masks(rule)

    def of_items(batches):
        for batch in parts(batches):
            h, bounds = _words([t or "" for t in texts_of(batch, "item_text")])
            out: list[list] = [[], [], [], []]
            for k, item in enumerate(batch.column(batch.schema.get_field_index("item")).to_pylist()):
                for m, key in seeds(h[bounds[k] : bounds[k + 1]], rule):
                    for column, value in zip(out, (np.full(len(key), m, np.int32), key.view(np.int64), np.full(len(key), item, np.int64), np.arange(len(key), dtype=np.int32))):
                        column.append(value)
            if out[0]:
                yield pa.RecordBatch.from_arrays([pa.array(np.concatenate(c)) for c in out], names=["mask", "key", "item", "place"])

    table = store(items.select("item", "item_text").mapInArrow(of_items, "mask int, key bigint, item bigint, place int"), "seeds")
    bits = min(MOST_BITS, max(16, (8 * table.count()).bit_length()))
    sent = docs.sparkSession.sparkContext.broadcast(_bitmap(table, bits))  # 2**MOST_BITS bits at most
    keyed = docs.withColumns({"h1": F.xxhash64(text), "h2": F.xxhash64(F.lit(1), text)})

    def of_texts(batches):
        seen = sent.value
        for batch in parts(batches):
            texts = [t or "" for t in texts_of(batch, text)]
            ids = np.stack([batch.column(batch.schema.get_field_index(c)).to_numpy() for c in ("h1", "h2")])
            for group in hashing.groups(texts, AT_ONCE):
                h, bounds = _words([texts[i] for i in group])
                for m, mask in enumerate(all_masks):
                    windows = hashing.windows(h, mask)
                    top = (windows >> np.uint64(64 - bits)).astype(np.int64)
                    at = np.flatnonzero(seen[top >> 3] >> (top & 7).astype(np.uint8) & 1)
                    j = np.searchsorted(bounds, at, "right") - 1
                    inside = at + max(mask) < bounds[j + 1]
                    at, j = at[inside], j[inside]
                    h1, h2 = ids[:, np.array(group)[j]] if len(j) else ids[:, :0]
                    yield pa.RecordBatch.from_arrays([pa.array(np.full(len(at), m, np.int32)), pa.array(windows[at].view(np.int64)), pa.array(h1), pa.array(h2), pa.array((at - bounds[j]).astype(np.int32))], names=["mask", "key", "h1", "h2", "at"])
        give_back()

    hits = keyed.select("h1", "h2", text).mapInArrow(of_texts, "mask int, key bigint, h1 bigint, h2 bigint, at int")
    pairs = spread(hits, table, ["mask", "key"], "h1").select("h1", "h2", "item", (F.col("at") - F.col("place")).alias("diagonal")).distinct()
    pairs = store(pairs.groupBy("h1", "h2", "item").agg(F.sort_array(F.collect_list("diagonal")).alias("diagonals")), "pairs")
    met = small(store(pairs.select("h1", "h2").distinct(), "met"))
    texts = keyed.join(met, ["h1", "h2"], "left_semi").dropDuplicates(["h1", "h2"]).select("h1", "h2", F.col(text).alias("text"))
    laid = pairs.join(texts, ["h1", "h2"]).join(items, "item").select("h1", "h2", "item_id", "text", "item_text", "diagonals")
    kind = arrow.value_type.field("item_id").type

    def compare(batches):
        for batch in parts(batches):
            get = lambda c: batch.column(batch.schema.get_field_index(c))
            bodies, others = texts_of(batch, "text"), texts_of(batch, "item_text")
            keep, found = [], []
            for i, diagonals in enumerate(get("diagonals").to_pylist()):
                h, w = _words([bodies[i]])[0], _words([others[i]])[0]
                if x := best(h, w, diagonals, rule):
                    keep.append(i)
                    found.append(x)
            keep = pa.array(keep, pa.int64())
            yield pa.RecordBatch.from_arrays([get("h1").take(keep), get("h2").take(keep), get("item_id").take(keep).cast(kind), *(pa.array([x[k] for x in found], pa.int32()) for k in range(3))], names=["h1", "h2", "item_id", "first_word", "last_word", "n_equal"])

    id_type = items.schema["item_id"].dataType.simpleString()
    rows = laid.mapInArrow(compare, f"h1 bigint, h2 bigint, item_id {id_type}, first_word int, last_word int, n_equal int")
    overlaps = rows.groupBy("h1", "h2").agg(F.collect_list(F.struct("item_id", "first_word", "last_word", "n_equal")).alias("overlaps"))
    out = spread(keyed.withColumn("_spread", F.monotonically_increasing_id()), store(overlaps, "overlaps"), ["h1", "h2"], "_spread", "left")
    return out.withColumn("overlaps", F.coalesce("overlaps", F.array().cast(ddl))).drop("h1", "h2", "_spread")


def decontaminate(docs: DataFrame, benchmark: DataFrame, rule: Rule = Rule(), *, text: str = "text", item_text: str = "text", item_id: str = "item_id") -> DataFrame:
    """Adds overlaps (item, words of the text, equal words; the most equal words first) and contaminated."""
    docs = docs.drop(*(c for c in ("overlaps", "contaminated") if c in docs.columns))
    items = benchmark.select(F.col(item_id).alias("item_id"), F.col(item_text).alias("item_text")).where("item_id IS NOT NULL AND item_text IS NOT NULL")
    ddl, arrow = _overlap_type(benchmark, item_id)
    n = items.agg(F.coalesce(F.sum(F.regexp_count("item_text", F.lit("[^ ]+"))), F.lit(0)), F.coalesce(F.sum(F.char_length("item_text")), F.lit(0))).first()
    if n[0] <= BLOCK_WORDS and n[1] <= 32 * BLOCK_WORDS:
        found = _scan(docs, Index([(r.item_id, r.item_text) for r in items.collect()], rule), text, ddl, arrow)
    else:
        own = {c: f"_own_{c}" for c in docs.columns if c in ("h1", "h2", "_spread")}
        found = _joined(docs.withColumnsRenamed(own), items, rule, text, ddl, arrow).withColumnsRenamed({v: k for k, v in own.items()})
    order = F.array_sort("overlaps", lambda a, b: F.coalesce(*(F.when(x < y, -1).when(x > y, 1) for x, y in ((b["n_equal"], a["n_equal"]), (a["item_id"], b["item_id"]), (a["first_word"], b["first_word"]))), F.lit(0)))
    return found.select(*docs.columns, order.alias("overlaps")).withColumn("contaminated", F.size("overlaps") > 0)
