"""Quality rules as a bitmask ledger, with DataFrame functions only.

``measure`` reads each text once; ``ledger`` turns the measurements into one bit for each failed rule; ``verdict``
applies a versioned policy to the stored bits; ``ablation`` aggregates the bits, so that policies can be compared
without reading a text again. All of it is narrow but for the ablation, whose groups are bit patterns.

Nulls: a null text has no words and fails ``few_words``. Ties, repeated rows and empty tables need no care, since
every row is judged on its own. Columns of the input with a new column's name are replaced.
"""

from __future__ import annotations

from dataclasses import dataclass

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: Positions that fit beside a hash prefix in one long.
_POS = (1 << 21) - 1

_WS_LITERAL = "concat(' ', char(9), char(10), char(11), char(12), char(13))"

#: Words in 3-word windows that occur at least twice: windows are hashed, sorted with their positions in the low
#: bits, and compared with their neighbours; each array(...) binds a value once, so that nothing is computed anew.
_PACKED = f"""
transform(array(sort_array(transform(h, (x, i) -> (x & ~{_POS}L) | i))), p ->
  transform(array(sort_array(transform(filter(sequence(0, size(p) - 1), j ->
      (j > 0 AND (get(p, j - 1) & ~{_POS}L) = (get(p, j) & ~{_POS}L)
             AND get(h, cast(get(p, j - 1) & {_POS}L as int)) = get(h, cast(get(p, j) & {_POS}L as int)))
      OR (j < size(p) - 1 AND (get(p, j + 1) & ~{_POS}L) = (get(p, j) & ~{_POS}L)
             AND get(h, cast(get(p, j + 1) & {_POS}L as int)) = get(h, cast(get(p, j) & {_POS}L as int)))),
    j -> get(p, j) & {_POS}L))), q ->
  aggregate(sequence(0, size(q) - 1), 0L, (a, j) ->
    a + CASE WHEN j = size(q) - 1 THEN 3L ELSE least(3L, get(q, j + 1) - get(q, j)) END))[0])[0]
"""

#: The same for texts of over 2**21 words: sorted (hash, position) pairs.
_PAIRED = """
transform(array(sort_array(transform(h, (x, i) -> struct(x AS x, i AS i)))), p ->
  transform(array(sort_array(transform(filter(sequence(0, size(p) - 1), j ->
      (j > 0 AND get(p, j - 1).x = get(p, j).x) OR (j < size(p) - 1 AND get(p, j + 1).x = get(p, j).x)),
    j -> cast(get(p, j).i as long)))), q ->
  aggregate(sequence(0, size(q) - 1), 0L, (a, j) ->
    a + CASE WHEN j = size(q) - 1 THEN 3L ELSE least(3L, get(q, j + 1) - get(q, j)) END))[0])[0]
"""

_REPEATED = f"""
CASE WHEN size(w) < 3 THEN 0L ELSE
transform(array(transform(sequence(0, size(w) - 3), i -> xxhash64(get(w, i), get(w, i + 1), get(w, i + 2)))), h ->
  CASE WHEN size(array_distinct(h)) = size(h) THEN 0L
       WHEN size(h) <= {_POS} THEN {_PACKED}
       ELSE {_PAIRED} END)[0] END
"""


def _measures(text: str) -> str:
    body = f"coalesce(cast({text} as string), '')"
    words = f"transform(array(btrim(t, {_WS_LITERAL})), b -> CASE WHEN b = '' THEN cast(array() as array<string>) ELSE split(b, '[\\\\x20\\\\x09-\\\\x0D]+') END)[0]"
    lines = f"filter(split(t, '\\n'), l -> length(btrim(l, {_WS_LITERAL})) > 0)"
    return f"""
transform(array({body}), t -> transform(array({words}), w -> transform(array({lines}), l -> named_struct(
  'n_words', cast(size(w) as long),
  'word_chars', cast(length(translate(t, {_WS_LITERAL}, '')) as long),
  'n_symbols', cast(length(t) - length(translate(t, '#*$%&|<>', '')) as long),
  'n_lines', cast(size(l) as long),
  'n_dup_lines', cast(size(l) - size(array_distinct(l)) as long),
  'n_repeat_words', {_REPEATED},
  'n_shouts', cast(length(t) - length(translate(t, '!', '')) as long)))[0])[0])[0]
"""


MEASURES = ("n_words", "word_chars", "n_symbols", "n_lines", "n_dup_lines", "n_repeat_words", "n_shouts")

#: Each rule fails where its SQL condition holds; its bit is its place here. Rules are only ever appended.
RULES: tuple[tuple[str, str], ...] = (
    ("few_words", "n_words < 50"),
    ("repeated_words", "100 * n_repeat_words > 50 * n_words"),
    ("many_words", "n_words > 100000"),
    ("short_words", "word_chars < 2 * n_words"),
    ("long_words", "word_chars > 15 * n_words"),
    ("symbols", "10 * n_symbols > 2 * n_words"),
    ("repeated_lines", "100 * n_dup_lines > 30 * n_lines"),
    ("shouting", "10 * n_shouts > 5 * n_words"),
)
BIT = {name: i for i, (name, _) in enumerate(RULES)}


@dataclass(frozen=True)
class Policy:
    """A version, the rules it enforces, and how many of them a kept text may fail."""

    version: str
    rules: tuple[str, ...]
    allowed: int = 0

    @property
    def mask(self) -> int:
        return sum(1 << BIT[r] for r in self.rules)

    def keeps(self, bits: Column) -> Column:
        return F.bit_count(bits.bitwiseAND(F.lit(self.mask).cast("long"))) <= self.allowed


BASE = Policy("base", ("few_words", "repeated_words"))
POLICIES = {
    p.version: p
    for p in (
        BASE,
        Policy("v1", tuple(n for n, _ in RULES)),
        Policy("v1-lenient", tuple(n for n, _ in RULES if n not in BASE.rules), allowed=1),
    )
}


def measure(docs: DataFrame, text: str = "text") -> DataFrame:
    """All columns and the measurements of each text."""
    keep = [c for c in docs.columns if c not in MEASURES]
    return docs.withColumn("_m", F.expr(_measures(f"`{text}`"))).select(*keep, *(F.col(f"_m.{m}").alias(m) for m in MEASURES))


def ledger(measured: DataFrame) -> DataFrame:
    """Adds fail_bits: bit i is set where rule i fails."""
    bits = F.lit(0).cast("long")
    for i, (_, fails) in enumerate(RULES):
        bits = bits.bitwiseOR(F.when(F.expr(fails), F.lit(1 << i).cast("long")).otherwise(F.lit(0).cast("long")))
    return measured.withColumn("fail_bits", bits)


def verdict(book: DataFrame, policy: Policy) -> DataFrame:
    """Adds base_failed and kept."""
    failed = ~BASE.keeps(F.col("fail_bits"))
    return book.withColumn("base_failed", failed).withColumn("kept", ~failed & policy.keeps(F.col("fail_bits")))


def ablation(book: DataFrame, policy: Policy) -> DataFrame:
    """For each rule of a policy: texts that fail it, that fail it alone, and that are kept without it."""
    patterns = book.groupBy("fail_bits").agg(F.count(F.lit(1)).alias("n"))
    rules = F.explode(F.array(*(F.struct(F.lit(r).alias("rule"), F.lit(1 << BIT[r]).cast("long").alias("bit")) for r in policy.rules)))
    p = patterns.select("fail_bits", "n", rules.alias("r")).select("fail_bits", "n", "r.rule", "r.bit")
    seen = F.col("fail_bits").bitwiseAND(F.lit(policy.mask).cast("long"))
    without = F.bit_count(seen.bitwiseAND(F.bitwise_not(F.col("bit")))) <= policy.allowed
    count = lambda c: F.coalesce(F.sum(F.when(c, F.col("n"))), F.lit(0).cast("long"))
    return p.groupBy("rule").agg(
        count(seen.bitwiseAND(F.col("bit")) != 0).alias("n_failed"), count(seen == F.col("bit")).alias("n_failed_alone"),
        count(policy.keeps(F.col("fail_bits"))).alias("n_kept"), count(without).alias("n_kept_without"),
    )
