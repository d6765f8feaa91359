"""Language-model scores: the marginal probability of a text over all segmentations into vocabulary pieces.

The lattice of a word has an arc for each vocabulary piece in it, and one for the word as a whole if the training
texts have it. Piece probabilities start from the existing vocabulary's scores (which are ranks, so a piece of rank r
weighs 1/(r+2)) and are fitted by one pass of forward-backward over all distinct training words. Word arcs have the
word's count less a discount, as a share of all training words; what the discount takes goes to the pieces, so
the probabilities of all words add up to one. Pieces do not cross words, so the sum over all segmentations of a text
is the product of those of its words; the forward recursion runs in log space, for many words of one length side by
side, once for each distinct word of the corpus. Characters that no piece has are spelled in bytes. After each word
the text ends with the share that ends have among the training tokens.

Word counts of the whole corpus are one table, which grows with it. For each text the frequent words (at most ``HEAD``
of them, sent to the executors) are summed where the text is read; its other words are joined with the table.

Nulls: a null text counts as empty, which is the end event alone. Null ids are allowed, repeated rows get equal rows,
an empty table gives an empty one. Only the text and the id are read, so other columns may have any name. Without
training texts every count is 0 and the pieces have the probabilities of their ranks.
"""

from __future__ import annotations

import math
from collections import Counter
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import hashing
from .common import give_back, held, parts, store_for, texts_of

#: Frequent words that are broadcast; words that a task counts before it hands them on.
HEAD, FLUSH = 200_000, 250_000
#: The end event among the words (no word has a blank); the mark that starts a word's first piece.
END, MARK = b" ", "▁"
#: Weight of the prior in the fit, in pieces; characters of the words that are looked at side by side.
PRIOR, CELLS = 1_000.0, 1 << 15
LOG10 = math.log(10)


def words_of(text: str | None) -> list[bytes]:
    return (text or "").encode().lower().split()


@dataclass(frozen=True)
class Vocabulary:
    """Pieces by rank, bytes apart."""

    path: str

    def load(self):
        import sentencepiece

        return sentencepiece.SentencePieceProcessor(model_file=self.path)


class Pieces:
    """The pieces of a vocabulary as hashes of their characters, and their prior probabilities."""

    def __init__(self, sp):
        real = [i for i in range(sp.get_piece_size()) if not (sp.is_control(i) or sp.is_unknown(i))]
        real.sort(key=lambda i: (-sp.get_score(i), i))
        prior = 1.0 / (np.arange(len(real)) + 2)
        self.prior = prior / prior.sum()
        self.byte_at = {int(sp.id_to_piece(i)[3:-1], 16): k for k, i in enumerate(real) if sp.is_byte(i)}
        spelled = [(k, sp.id_to_piece(i)) for k, i in enumerate(real) if not sp.is_byte(i)]
        self.longest = max(len(t) for _, t in spelled)
        by_length: dict[int, list] = {}
        for k, t in spelled:
            by_length.setdefault(len(t), []).append((k, t))
        keys, at = [], []
        for n, group in by_length.items():
            points = _points([t for _, t in group]).reshape(-1, n)
            keys.append(self._mixed(_sums(points)[:, n], n))
            at += [k for k, _ in group]
        order = np.argsort(np.concatenate(keys))
        self.keys, self.at = np.concatenate(keys)[order], np.array(at, np.int32)[order]
        self.seen = np.zeros(1 << 20, bool)
        self.seen[(self.keys >> np.uint64(44)).astype(np.int64)] = True

    @staticmethod
    def _mixed(h: np.ndarray, n: int) -> np.ndarray:
        return hashing.mix(h + np.uint64(n))

    def arcs(self, points: np.ndarray) -> list[np.ndarray]:
        """For words of one length (rows of characters): by arc length less one, the piece from each place on, or -1."""
        n, sums, out = points.shape[1], _sums(points), []
        shift = _powers(_INVERSE, n + 1)
        for k in range(1, min(n, self.longest) + 1):
            h = self._mixed((sums[:, k:] - sums[:, : n - k + 1]) * shift[: n - k + 1], k)
            piece = np.full(h.shape, -1, np.int32)
            maybe = np.nonzero(self.seen[(h >> np.uint64(44)).astype(np.int64)])
            if len(maybe[0]):
                wanted = h[maybe]
                found = np.minimum(np.searchsorted(self.keys, wanted), len(self.keys) - 1)
                piece[maybe] = np.where(self.keys[found] == wanted, self.at[found], -1)
            out.append(piece)
        return out


#: An odd factor and its inverse modulo 2**64, so that a difference of two sums can be moved to the origin.
_BASE = np.uint64(0x9E3779B97F4A7C15)
_INVERSE = np.uint64(pow(int(_BASE), -1, 1 << 64))


def _points(words: list[str]) -> np.ndarray:
    return np.frombuffer("".join(words).encode("utf-32-le", "replace"), np.uint32)


def _powers(factor: np.uint64, n: int) -> np.ndarray:
    steps = np.full(n, factor, np.uint64)
    steps[0] = 1
    return np.multiply.accumulate(steps)


def _sums(points: np.ndarray) -> np.ndarray:
    """For all beginnings of each row the sum of its characters, each times a power of the factor."""
    out = np.zeros((points.shape[0], points.shape[1] + 1), np.uint64)
    np.cumsum((points.astype(np.uint64) + np.uint64(1)) * _powers(_BASE, points.shape[1]), axis=1, out=out[:, 1:])
    return out


def _paths(weight: list[np.ndarray], n: int, backward: bool = False) -> np.ndarray:
    """(j, row): logarithm of the summed weight of all paths over the first j characters, or over the last j ones."""
    rows = len(weight[0])
    out = np.full((n + 1, rows), -np.inf)
    out[0] = 0
    if rows >= 16:
        for j in range(1, n + 1):
            for k in range(1, min(j, len(weight)) + 1):
                out[j] = np.logaddexp(out[j], out[j - k] + weight[k - 1][:, n - j if backward else j - k])
        return out
    for r in range(rows):  # few long words: arc by arc
        arcs, sums = [w[r].tolist() for w in weight], [0.0]
        for j in range(1, n + 1):
            into = [sums[j - k] + w for k in range(1, min(j, len(arcs)) + 1) if (w := arcs[k - 1][n - j if backward else j - k]) != -math.inf]
            top = max(into, default=-math.inf)
            sums.append(top if top == -math.inf else top + math.log(sum(math.exp(x - top) for x in into)))
        out[:, r] = sums
    return out


class Lattice:
    """Marginal probabilities of words over the segmentations into pieces, given expected counts of the pieces."""

    def __init__(self, pieces: Pieces, counts: np.ndarray | None = None):
        self.pieces = pieces
        mass = PRIOR * pieces.prior + (counts if counts is not None else 0)
        self.log = np.append(np.log(mass / mass.sum()), -np.inf)  # the last one stands for no piece
        self.spelled: dict[int, float] = {}

    def _bytes(self, point: int) -> list[int]:
        return [self.pieces.byte_at[b] for b in chr(point).encode("utf-8", "replace")]

    def _spell(self, points: np.ndarray) -> np.ndarray:
        each, back = np.unique(points, return_inverse=True)
        for p in each.tolist():
            if p not in self.spelled:
                self.spelled[p] = float(self.log[self._bytes(p)].sum())
        return np.array([self.spelled[p] for p in each.tolist()])[back]

    def _groups(self, words: list[str]):
        """(indexes, characters) of words of one length, each after the mark, in blocks of about CELLS characters."""
        by_length: dict[int, list[int]] = {}
        for i, w in enumerate(words):
            by_length.setdefault(len(w), []).append(i)
        for n, group in by_length.items():
            step = max(1, CELLS // (n + 1))
            for a in range(0, len(group), step):
                part = group[a : a + step]
                yield part, _points([MARK + words[i] for i in part]).reshape(len(part), n + 1)

    def _forward(self, points: np.ndarray):
        arcs = self.pieces.arcs(points)
        weight = [self.log[a] for a in arcs]
        lone = arcs[0] < 0
        if lone.any():
            weight[0][lone] = self._spell(points[lone])
        return arcs, weight, lone, _paths(weight, points.shape[1])

    def log_probabilities(self, words: list[str]) -> np.ndarray:
        """Logarithm of the summed probability of all segmentations of each word."""
        out = np.zeros(len(words))
        for part, points in self._groups(words):
            out[part] = self._forward(points)[3][-1]
        return out

    def expected(self, words: list[str]) -> np.ndarray:
        """How often each piece is used, summed over the words: each word's segmentations by their probabilities."""
        total = np.zeros(len(self.pieces.prior))
        for _, points in self._groups(words):
            arcs, weight, lone, alpha = self._forward(points)
            n = points.shape[1]
            beta = _paths(weight, n, backward=True)[::-1]
            for k, (piece, w) in enumerate(zip(arcs, weight), 1):
                used = np.exp(alpha[: n - k + 1].T + w + beta[k:].T - alpha[n][:, None])
                has = piece >= 0
                total += np.bincount(piece[has], weights=used[has], minlength=len(total))
                if k == 1 and lone.any():
                    each, back = np.unique(points[lone], return_inverse=True)
                    for p, c in zip(each.tolist(), np.bincount(back, weights=used[lone])):
                        np.add.at(total, self._bytes(p), c)
        return total


@dataclass(frozen=True)
class Model:
    """What the texts are scored by: counts of the training texts and the fitted pieces."""

    n_words: int
    n_distinct: int
    n_ends: int
    discount: float
    pieces: np.ndarray

    @property
    def end(self) -> float:
        """Logarithm (base 10) of the probability that a text ends after a word."""
        return math.log10((self.n_ends + 0.5) / (self.n_words + self.n_ends + 1))

    def scores(self, lattice: Lattice, words: list[bytes], counts: np.ndarray) -> np.ndarray:
        """Logarithm (base 10) of each word's probability, word arc and pieces together."""
        spelled = lattice.log_probabilities([w.decode("utf-8", "replace") for w in words])
        going_on = math.log1p(-(10**self.end))
        if self.n_words == 0:
            return (spelled + going_on) / LOG10
        whole = np.log(np.maximum(counts - self.discount, 1e-300) / self.n_words)
        whole[counts <= 0] = -np.inf
        return (np.logaddexp(whole, spelled + math.log(self.discount * self.n_distinct / self.n_words)) + going_on) / LOG10


def count_words(docs: DataFrame, training: Column, text: str) -> DataFrame:
    """(word, c): every word of the corpus and its count in the training texts; END counts these texts."""

    def run(batches):
        counts: Counter = Counter()
        others: set = set()

        def rows():
            new = [*counts, *(w for w in others if w not in counts)]
            out = pa.RecordBatch.from_arrays([pa.array(new, pa.binary()), pa.array([counts[w] for w in new], pa.int64())], names=["word", "c"])
            counts.clear()
            others.clear()
            return out

        for batch in parts(batches):
            train = batch.column(1).to_pylist()
            for t, body in zip(train, texts_of(batch, text)):
                found = words_of(body)
                if t:
                    counts.update(found)
                    counts[END] += 1
                else:
                    others.update(found)
                if len(counts) + len(others) > FLUSH:
                    yield rows()
        yield rows()

    partial = docs.select(text, F.coalesce(training, F.lit(False)).alias("_training")).mapInArrow(run, "word binary, c bigint")
    return partial.groupBy("word").agg(F.sum("c").alias("c"))


def _pieces(vocabulary: Vocabulary) -> Pieces:
    return held(("pieces", vocabulary), lambda: Pieces(vocabulary.load()))


def fit(words: DataFrame, vocabulary: Vocabulary) -> np.ndarray:
    """Expected counts of the pieces in the distinct training words, by forward-backward under the ranks' weights."""

    def run(batches):
        lattice, total = Lattice(_pieces(vocabulary)), None
        for batch in batches:
            found = lattice.expected([w.decode("utf-8", "replace") for w in batch.column(0).to_pylist()])
            total = found if total is None else total + found
        if total is not None:
            at = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array(at.astype(np.int32)), pa.array(total[at])], names=["piece", "c"])
        give_back()

    out = np.zeros(len(_pieces(vocabulary).prior))
    pieces = words.where((F.col("c") > 0) & (F.col("word") != F.lit(END))).select("word").mapInArrow(run, "piece int, c double")
    for r in pieces.groupBy("piece").agg(F.sum("c").alias("c")).collect():  # a row for each piece at most
        out[r.piece] = r.c
    return out


def learn(words: DataFrame, vocabulary: Vocabulary) -> Model:
    """The model of a table of words and counts. The discount follows from how many words come once and twice."""
    is_end, c = F.col("word") == F.lit(END), F.col("c")
    of = lambda x: F.coalesce(F.sum(F.when(~is_end, x)), F.lit(0))
    n, v, once, twice, ends = words.agg(of(c), of((c > 0).cast("long")), of((c == 1).cast("long")), of((c == 2).cast("long")), F.coalesce(F.sum(F.when(is_end, c)), F.lit(0))).first()
    discount = min(0.95, max(0.05, once / (once + 2 * twice))) if once + twice else 0.5
    return Model(n, v, ends, discount, fit(words, vocabulary))


def _score_words(words: DataFrame, vocabulary: Vocabulary, model: Model) -> DataFrame:
    """Adds lat, the logarithm (base 10) of each word's marginal probability."""
    sent = words.sparkSession.sparkContext.broadcast(model)  # a number for each piece

    def run(batches):
        lattice = Lattice(_pieces(vocabulary), sent.value.pieces)
        for batch in batches:
            found, c = batch.column(0).to_pylist(), batch.column(1).to_numpy()
            lat = sent.value.scores(lattice, [b"" if w == END else w for w in found], c)
            lat[[i for i, w in enumerate(found) if w == END]] = sent.value.end
            yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(1), pa.array(lat, pa.float64())], names=["word", "c", "lat"])
        give_back()

    return words.select("word", "c").mapInArrow(run, "word binary, c bigint, lat double")


def _frequent(words: DataFrame) -> DataFrame:
    """The words whose count is in the topmost classes of counts that hold at most ``HEAD`` words together."""
    of = F.floor(F.log2("c") * 16)
    sizes = sorted(((r.k, r.n) for r in words.where("c > 1").groupBy(of.alias("k")).agg(F.count(F.lit(1)).alias("n")).collect()), reverse=True)
    cut, held = None, 0  # a class for each sixteenth of a doubling: some hundred rows
    for k, n in sizes:
        held += n
        if held > HEAD:
            break
        cut = k
    return words.where((F.col("c") > 1) & (of >= cut)) if cut is not None else words.limit(0)


_DOC = "rid bigint, id {id}, held_out boolean, n_tokens bigint, n_known bigint, base double, lat double, rare array<struct<word:binary,k:bigint>>"


def score_texts(docs: DataFrame, training: Column, held_out: Column, vocabulary: Vocabulary, *, text: str = "text", doc_id: str = "doc_id") -> DataFrame:
    """One row for each text: held_out, n_tokens, n_known, train_tokens, base_score and score (base 10)."""
    store = store_for(docs)
    counted = store(count_words(docs, training, text), "words")
    model = learn(counted, vocabulary)
    words = store(_score_words(counted, vocabulary, model), "scored")
    ends = model.n_ends
    n, v = model.n_words + ends, model.n_distinct + (ends > 0)
    floor = math.log10(n + v + 1)
    head = {bytes(r.word): (math.log10(r.c + 1) - floor, r.lat, r.c > 0) for r in _frequent(words).collect()}
    head[END] = (math.log10(ends + 1) - floor, model.end, ends > 0)
    sent = docs.sparkSession.sparkContext.broadcast(head)  # at most HEAD words
    id_type = docs.schema[doc_id].dataType.simpleString()

    def run(batches):
        from pyspark import TaskContext

        rid, get = TaskContext.get().partitionId() << 40, sent.value.get
        end_base, end_lat, end_known = sent.value[END]
        kind = pa.list_(pa.struct([("word", pa.binary()), ("k", pa.int64())]))
        for batch in parts(batches):
            out: list[list] = [[] for _ in range(6)]
            for body in texts_of(batch, text):
                found = words_of(body)
                base, lat, known, rare = end_base, end_lat, int(end_known), []
                for w, k in Counter(found).items():
                    at = get(w)
                    if at is None:
                        rare.append({"word": w, "k": k})
                    else:
                        base += k * at[0]
                        lat += k * at[1]
                        known += k * at[2]
                for column, value in zip(out, (rid, len(found) + 1, known, base, lat, rare)):
                    column.append(value)
                rid += 1
            yield pa.RecordBatch.from_arrays(
                [pa.array(out[0], pa.int64()), batch.column(0), batch.column(2), pa.array(out[1], pa.int64()), pa.array(out[2], pa.int64()), pa.array(out[3], pa.float64()), pa.array(out[4], pa.float64()), pa.array(out[5], kind)],
                names=["rid", "id", "held_out", "n_tokens", "n_known", "base", "lat", "rare"],
            )

    read = docs.select(F.col(doc_id).alias("_id"), F.col(text), F.coalesce(held_out, F.lit(False)).alias("_held"))
    rows = store(read.mapInArrow(run, _DOC.format(id=id_type)), "texts")
    rare = rows.select("rid", F.explode("rare").alias("r")).select("rid", F.col("r.word").alias("word"), F.col("r.k").alias("k"))
    rare = rare.join(words, "word")
    k, c = F.col("k"), F.col("c")
    sums = rare.groupBy("rid").agg(
        F.sum(k * (F.log10(c + 1) - F.lit(floor))).alias("b"), F.sum(k * F.col("lat")).alias("l"), F.sum(F.when(c > 0, k).otherwise(0)).alias("n")
    )
    zero = lambda x: F.coalesce(F.col(x), F.lit(0))
    return rows.drop("rare").join(sums, "rid", "left").select(
        F.col("id").alias(doc_id), "held_out", "n_tokens", (F.col("n_known") + zero("n")).alias("n_known"),
        F.lit(n).cast("long").alias("train_tokens"), (F.col("base") + zero("b")).alias("base_score"), (F.col("lat") + zero("l")).alias("score"),
    )
