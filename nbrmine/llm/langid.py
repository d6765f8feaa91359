"""Language identification by cross-parsing entropy.

For each language a suffix automaton is built of labelled text. A text is parsed against each automaton: from where
the last phrase ended, the longest match in the labelled text is the next phrase. A phrase is named by its place in
the labelled text, so the measure of a language is phrases * log2(length of its labelled text) for each letter; the
least one wins. The automata of all languages lie in one transition table, in which a missing transition holds the
restart with a mark, so that many stretches of text are parsed side by side.

A text is cut into stretches of ``BLOCK`` letters that are parsed at the same time, each as if a phrase began there.
Then the parse of each stretch is carried on into the next one until both are in one state, from where on they are
equal; so the number of phrases is that of one parse of the whole text. Parses that do not meet within a stretch are
made again letter by letter. Letters are lower-cased; runs of anything else are one space. A letter that a language
lacks is a phrase of its own.

Nulls and texts without a letter get ``und`` and score 0. With one language the score is 1; with no labelled text
every text gets ``und``. Of equal languages the first in code-point order wins. Repeated rows get equal results, an
empty table gives an empty one. Columns named lang_pred or score are replaced; no other column is touched.
"""

from __future__ import annotations

from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

from .common import held, texts_of, with_arrow

BLOCK = 384
UNDETERMINED = "und"
#: Letters times languages that are parsed side by side at most; a longer text is parsed in turns.
AT_ONCE = 4_000_000
#: Languages that are learned at most: those with the most labelled rows.
MOST_LANGUAGES = 200


class SuffixAutomaton:
    """States and transitions of the smallest automaton that reads every substring of a text."""

    def __init__(self, text: str):
        self.next: list[dict[str, int]] = [{}]
        link, length, last = [-1], [0], 0
        for c in text:
            new = len(self.next)
            self.next.append({})
            length.append(length[last] + 1)
            link.append(0)
            at = last
            while at != -1 and c not in self.next[at]:
                self.next[at][c] = new
                at = link[at]
            if at != -1:
                to = self.next[at][c]
                if length[to] == length[at] + 1:
                    link[new] = to
                else:
                    copy = len(self.next)
                    self.next.append(dict(self.next[to]))
                    length.append(length[at] + 1)
                    link.append(link[to])
                    while at != -1 and self.next[at].get(c) == to:
                        self.next[at][c] = copy
                        at = link[at]
                    link[to] = link[new] = copy
            last = new


def normalise(text: str) -> str:
    """Lower-cased letters; one space for each run of other characters, none at the ends."""
    return " ".join("".join(c if c.isalpha() else " " for c in text.lower()).split())


@dataclass(frozen=True)
class Samples:
    """Labelled text by language: what is learned, of bounded size."""

    texts: tuple[tuple[str, str], ...]


def learn(docs: DataFrame, known: Column, *, text: str = "text", lang: str = "lang", doc_id: str = "doc_id", rows: int = 96, chars: int = 30_000, table_bytes: int = 96 << 20) -> Samples:
    """Samples of the labelled rows where ``known`` holds.

    For each language at most ``rows`` rows, those with the least hash, and of each an equal share of letters (twice
    ``chars`` / ``rows``), in all at most ``chars``. The transition table has a column for each letter of the samples,
    so where the letters of all languages are many, the samples are cut to fit ``table_bytes`` (500 characters at
    least). Of repeated rows, and of rows that share an id, none brings more than its share.
    """
    labelled = docs.where(known & F.col(lang).isNotNull()).select(F.col(lang).alias("l"), F.col(doc_id).alias("i"), F.col(text).alias("t"))
    names = [r.l for r in labelled.groupBy("l").agg(F.count(F.lit(1)).alias("n")).orderBy(F.desc("n"), "l").limit(MOST_LANGUAGES).collect()]
    labelled = labelled.where(F.col("l").isin(names) & F.col("t").isNotNull()).withColumn("h", F.xxhash64("l", "i", "t"))
    first = F.row_number().over(Window.partitionBy("l").orderBy("h"))
    chosen = [r.h for r in labelled.select("l", "h").withColumn("n", first).where(F.col("n") <= rows).select("h").distinct().collect()]
    share = max(1, 2 * chars // rows)
    found: dict[str, list[str]] = {}
    if chosen:
        short = labelled.where(F.col("h").isin(chosen)).select("l", "h", F.substring("t", 1, 4 * share).alias("t"))
        for r in sorted(short.groupBy("l", "h").agg(F.min("t").alias("t")).collect()):
            found.setdefault(r.l, []).append(normalise(r.t)[:share].strip())
    alphabet = {c for part in found.values() for t in part for c in set(t)}
    most = max(500, min(chars, table_bytes // (max(1, len(found)) * (len(alphabet) + 4) * 8)))
    out = []
    for name, part in sorted(found.items()):
        body = " ".join(t for t in dict.fromkeys(part) if t)[:most].strip()
        if body:
            out.append((name, f" {body} "))
    return Samples(tuple(out))


class Parser:
    """Counts phrases of many texts against all languages at once."""

    def __init__(self, samples: Samples):
        self.langs = [name for name, _ in samples.texts]
        letters = sorted({c for _, t in samples.texts for c in t if c != " "})
        self.width = len(letters) + 3  # space, the letters, an unknown letter, the end of a block
        self.unknown, self.end = self.width - 2, self.width - 1
        code = {" ": 0, **{c: i + 1 for i, c in enumerate(letters)}}
        symbol = np.zeros(0x10000, np.uint16)
        for p in range(0x10000):
            if not 0xD800 <= p < 0xE000 and (c := chr(p)).isalpha():
                symbol[p] = code.get(c, self.unknown)
        self.symbol = symbol
        tables, self.starts, base = [], [], 0
        for _, body in samples.texts:
            automaton = SuffixAutomaton(body).next
            size = len(automaton) + 1  # the last state stands between two phrases: every letter begins one
            between = (base + size - 1) * self.width
            restart = np.full(self.width, between, np.int64)
            for c, to in automaton[0].items():
                restart[code[c]] = (base + to) * self.width
            table = np.empty((size, self.width), np.int32)
            table[:] = ~restart
            for s, moves in enumerate(automaton):
                for c, to in moves.items():
                    table[s, code[c]] = (base + to) * self.width
            table[:, self.end] = (base + np.arange(size)) * self.width
            tables.append(table)
            self.starts.append(between)
            base += size
        self.table = np.concatenate(tables).ravel() if tables else np.zeros(0, np.int32)
        self.cost = np.array([np.log2(len(body) + 1) for _, body in samples.texts])

    def symbols(self, text: str) -> np.ndarray:
        points = np.frombuffer(text.lower().encode("utf-32-le", "replace"), np.uint32)
        far = points >= 0x10000
        codes = self.symbol[np.where(far, 0, points)]
        if far.any():
            codes[np.flatnonzero(far)] = [self.unknown if chr(p).isalpha() else 0 for p in points[far]]
        keep = codes != 0
        keep[1:] |= codes[:-1] != 0
        if len(keep):
            keep[0] = codes[0] != 0
        codes = codes[keep]
        return codes[:-1] if len(codes) and codes[-1] == 0 else codes

    def _one(self, codes: np.ndarray, state: int) -> tuple[int, int]:
        """Phrases that begin in a text, and the state at its end, letter by letter."""
        table, count = self.table, 0
        for c in codes.tolist():
            state = int(table[state + c])
            if state < 0:
                state = ~state
                count += 1
        return count, state

    def _parsed(self, texts: list[np.ndarray], entry: np.ndarray | None = None) -> tuple[np.ndarray, np.ndarray]:
        """Phrases that begin in each text and the state at its end, for each language; ``entry``: the states before it."""
        n_langs, width = len(self.langs), BLOCK
        blocks = np.array([-(-len(t) // width) for t in texts], np.int64)
        owner = np.repeat(np.arange(len(texts)), blocks)
        ends = np.cumsum(blocks)
        starts = np.array(self.starts, np.int32)
        before = np.repeat(starts[:, None], len(texts), axis=1) if entry is None else entry.astype(np.int32)
        if not len(owner):
            return np.zeros((n_langs, len(texts)), np.int64), before
        grid = np.full((len(owner), width), self.end, np.uint16)
        for t, last, k in zip(texts, ends, blocks):
            grid[last - k : last].reshape(-1)[: len(t)] = t
        steps = np.ascontiguousarray(grid.T)
        del grid
        state = np.repeat(starts, len(owner)).reshape(n_langs, len(owner))
        count = np.zeros((n_langs, len(owner)), np.int32)
        states, counts = np.empty((width, *state.shape), np.int32), np.empty((width, *state.shape), np.uint16)
        for k, column in enumerate(steps):
            to = self.table.take(state + column)
            failed = to >> 31
            count -= failed
            state = to ^ failed
            states[k], counts[k] = state, count
        # the parse of the stretch before goes on until it is in the state of this one's own parse
        has = blocks > 0
        first = (ends - blocks)[has]
        carried = np.concatenate([state[:, :1], state[:, :-1]], axis=1)
        carried[:, first] = before[:, has]
        more, extra, apart = np.zeros_like(count), np.zeros_like(count), np.ones(state.shape, bool)
        for k, column in enumerate(steps):
            to = self.table.take(carried + column)
            failed = to >> 31
            more -= failed
            carried = to ^ failed
            met = apart & (carried == states[k])
            extra[met] = (more - counts[k])[met]
            apart &= ~met
            if not apart.any():
                break
        total = np.stack([np.bincount(owner, weights=row, minlength=len(texts)) for row in count + extra]).astype(np.int64)
        after = before.copy()
        after[:, has] = state[:, ends[has] - 1]
        wrong = np.stack([np.bincount(owner, weights=row, minlength=len(texts)) for row in apart]) > 0
        for lang, i in zip(*np.nonzero(wrong)):
            total[lang, i], after[lang, i] = self._one(texts[i], int(before[lang, i]))
        return total, after

    def phrases(self, texts: list[np.ndarray]) -> np.ndarray:
        """Phrases of each text for each language."""
        most = max(BLOCK, AT_ONCE // max(1, len(self.langs)))
        if sum(map(len, texts)) <= most or len(texts) != 1:
            return self._parsed(texts)[0]
        total, state = np.zeros((len(self.langs), 1), np.int64), None
        for a in range(0, len(texts[0]), most):
            more, state = self._parsed([texts[0][a : a + most]], state)
            total += more
        return total

    def predict(self, texts: list[str | None]) -> tuple[list[str], list[float]]:
        """Language and score of each text; the score is by what share the winner beats the second."""
        langs, scores = [UNDETERMINED] * len(texts), [0.0] * len(texts)
        most = max(BLOCK, AT_ONCE // max(1, len(self.langs)))
        group: list[tuple[int, np.ndarray]] = []
        size = 0

        def flush():
            nonlocal group, size
            for (i, _), c in zip(group, (self.phrases([g for _, g in group]) * self.cost[:, None]).T):
                best = int(np.argmin(c))
                rest = min((float(x) for k, x in enumerate(c) if k != best), default=None)
                langs[i] = self.langs[best]
                scores[i] = 1.0 if rest is None else (rest - float(c[best])) / rest
            group, size = [], 0

        for i, t in enumerate(texts):
            codes = self.symbols(t) if t and self.langs else np.zeros(0, np.uint16)
            if codes.any():
                if size + len(codes) > most and group:
                    flush()
                group.append((i, codes))
                size += len(codes) + BLOCK
        if group:
            flush()
        return langs, scores


def _parser(samples: Samples) -> Parser:
    return held(("langid", samples), lambda: Parser(samples))


def identify(docs: DataFrame, samples: Samples, *, text: str = "text") -> DataFrame:
    """Adds lang_pred and score. The samples are broadcast; their size is bounded by ``learn``."""
    sent = docs.sparkSession.sparkContext.broadcast(samples)

    def work(batch):
        langs, scores = _parser(sent.value).predict(texts_of(batch, text))
        return [pa.array(langs, pa.string()), pa.array(scores, pa.float64())]

    return with_arrow(docs, [("lang_pred", "string"), ("score", "double")], work)
