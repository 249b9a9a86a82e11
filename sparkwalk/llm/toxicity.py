"""Toxicity by two class-conditional Kneser-Ney models that share their backoff.

The models spell words: order 8 over the bytes of a word with its ends, so inflected and
compounded forms of an expression count with it. A class has its own counts at the highest
order; below it both share continuation counts, order by order down to single letters, so a
rare expression is smoothed by what both classes have of its ends, and letters that neither
has seen in a context speak for neither class. A toxic text is ordinary but for a few words:
its likelihood mixes the two models word by word, with a share that labelled texts choose.
"""

from __future__ import annotations

from collections.abc import Iterator
from dataclasses import dataclass, field

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkwalk.llm.common import columns_of, id_remainder, table
from sparkwalk.llm.textkernel import _begins, hashed_runs, text_chunks

ORDER = 8
DISCOUNT = 0.75
TOXIC_SHARES = (0.001, 0.002, 0.005, 0.01, 0.02, 0.05, 0.1)  # of a toxic text's words, to choose from
SAMPLE = {1: 8000, 0: 16000}  # labelled rows a class that the classifier is fitted on, about
LETTERS = 256.0  # the lowest order is uniform over so many symbols
FIRST, LAST = 1, 2
CHUNK = 1 << 20
GRAMS_HELD = 1 << 20  # n-grams that a counting task holds before it sends them on
WORDS_HELD = 1 << 19  # words whose ratios a scoring task remembers
MOST_RATIO = 30.0
_FOLD = np.array([c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 else 0 for c in range(256)], dtype=np.uint8)


@dataclass
class Words:
    """The letter runs of some texts: folded bytes; hash, begin and end of each distinct word; the
    distinct word of every word; where each text's words begin."""

    folded: np.ndarray
    names: np.ndarray
    begins: np.ndarray
    ends: np.ndarray
    which: np.ndarray
    word_at: np.ndarray


def distinct_words(data: np.ndarray, offsets: np.ndarray) -> Words:
    folded = _FOLD[data]
    inside = folded > 0
    begins = _begins(inside, offsets[:-1])
    hashes, starts = hashed_runs(folded, inside, begins)
    last = inside.copy()
    last[:-1] &= ~inside[1:] | begins[1:]
    names, first, which = np.unique(hashes, return_index=True, return_inverse=True)
    return Words(folded, names, starts[first], np.flatnonzero(last)[first] + 1, which, np.searchsorted(starts, offsets))


def spelled(folded: np.ndarray, begins: np.ndarray, ends: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Packed n-grams of all given words in a row, and where each word's begin: one for each
    letter and one for the end, the context of the first being all word starts."""
    lens = ends - begins
    room = lens + ORDER  # ORDER - 1 starts and one end
    at = np.concatenate([[0], np.cumsum(room)])
    line = np.full(at[-1], FIRST, dtype=np.uint64)
    inner = np.repeat(at[:-1] + ORDER - 1 - np.concatenate([[0], np.cumsum(lens)[:-1]]), lens) + np.arange(lens.sum())
    line[inner] = folded[np.repeat(begins - np.concatenate([[0], np.cumsum(lens)[:-1]]), lens) + np.arange(lens.sum())]
    line[at[1:] - 1] = LAST
    code = np.zeros(len(line) - ORDER + 1, dtype=np.uint64)
    for j in range(ORDER):
        code = (code << np.uint64(8)) | line[j : len(line) - ORDER + 1 + j]
    n = lens + 1
    firsts = np.concatenate([[0], np.cumsum(n)[:-1]])
    return code[np.repeat(at[:-1] - firsts, n) + np.arange(n.sum())], firsts


def _found(keys: np.ndarray, wanted: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Where the `wanted` are in sorted keys, and whether they are there."""
    if not len(keys):
        return np.zeros(len(wanted), dtype=np.int64), np.zeros(len(wanted), dtype=bool)
    at = np.minimum(np.searchsorted(keys, wanted), len(keys) - 1)
    return at, keys[at] == wanted


@dataclass
class RatioModel:
    """log P(toxic) - log P(ordinary) of each n-gram, and of whatever else follows a context."""

    grams: np.ndarray
    gram_ratio: np.ndarray
    contexts: np.ndarray
    context_ratio: np.ndarray
    share: float = TOXIC_SHARES[0]
    slope: float = 1.0
    offset: float = 0.0
    known: tuple[np.ndarray, np.ndarray] = field(default_factory=lambda: (np.zeros(0, dtype=np.uint64), np.zeros(0)))

    def spelled_ratios(self, folded: np.ndarray, begins: np.ndarray, ends: np.ndarray) -> np.ndarray:
        """Log-likelihood ratio of each word as spelled."""
        codes, firsts = spelled(folded, begins, ends)
        at, held = _found(self.grams, codes)
        ratio = self.gram_ratio[at] if len(self.grams) else np.zeros(len(codes), dtype=np.float32)
        if not held.all():
            rest = np.flatnonzero(~held)
            at, seen = _found(self.contexts, codes[rest] >> np.uint64(8))
            ratio = ratio.copy()
            ratio[rest] = np.where(seen, self.context_ratio[at] if len(self.contexts) else 0, 0)
        return np.minimum(np.add.reduceat(ratio.astype(np.float64), firsts), MOST_RATIO)

    def word_ratios(self, words: Words) -> np.ndarray:
        """The ratio of each distinct word; those of earlier texts are remembered, in bounds."""
        names, ratios = self.known
        at, held = _found(names, words.names)
        out = np.where(held, ratios[at] if len(ratios) else 0.0, 0.0)
        new = np.flatnonzero(~held)
        if len(new):
            out[new] = self.spelled_ratios(words.folded, words.begins[new], words.ends[new])
            if len(names) + len(new) > WORDS_HELD:
                names, ratios = names[:0], ratios[:0]
            place = np.searchsorted(names, words.names[new])
            self.known = np.insert(names, place, words.names[new]), np.insert(ratios, place, out[new])
        return out

    def mean_ratios(self, column: pa.Array, shares: tuple[float, ...] | None = None) -> np.ndarray:
        """Length-normalised log-likelihood ratio of every text (a column for each of `shares`, by
        default the model's own): the toxic likelihood of a word is `share` parts of the toxic
        model and the rest of the ordinary one. 0 where there is no word."""
        shares = shares or (self.share,)
        out = np.zeros((len(column), len(shares)))
        for at, _, data, offsets in text_chunks(column, CHUNK):
            words = distinct_words(data, offsets)
            n = np.diff(words.word_at)
            full = np.flatnonzero(n)
            if len(full):
                grown = np.expm1(self.word_ratios(words))
                for j, share in enumerate(shares):
                    out[at + full, j] = np.add.reduceat(np.log1p(share * grown)[words.which], words.word_at[:-1][full]) / n[full]
        return out


def summed_grams(pieces: list[tuple[np.ndarray, ...]]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Pieces (gram, n1, n0) as one, in order of gram."""
    grams, of = np.unique(np.concatenate([p[0] for p in pieces]), return_inverse=True)
    return grams, *(np.bincount(of, weights=np.concatenate([p[i] for p in pieces]), minlength=len(grams)).astype(np.int64) for i in (1, 2))


def gram_counts(rows: DataFrame) -> DataFrame:
    """(gram, n1, n0): packed n-grams of all words with their counts in toxic and ordinary texts."""

    def counted(words: Words, label: np.ndarray) -> tuple[np.ndarray, ...]:
        codes, _ = spelled(words.folded, words.begins, words.ends)
        n = words.ends - words.begins + 1
        return codes, *(np.repeat(np.bincount(words.which[label == k], minlength=len(n)), n) for k in (1, 0))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        pieces: list[tuple[np.ndarray, ...]] = []

        def sent() -> pa.RecordBatch:
            grams, n1, n0 = pieces[0]
            return pa.RecordBatch.from_arrays([pa.array(grams.view(np.int64)), pa.array(n1), pa.array(n0)], ["gram", "n1", "n0"])

        for batch in batches:
            toxic = batch.column("toxic").to_numpy(zero_copy_only=False)
            for at, end, data, offsets in text_chunks(batch.column("text"), CHUNK):
                words = distinct_words(data, offsets)
                if len(words.names):
                    pieces = [summed_grams([*pieces, counted(words, np.repeat(toxic[at:end], np.diff(words.word_at)))])]
                    if len(pieces[0][0]) > GRAMS_HELD:
                        yield sent()
                        pieces = []
        if pieces:
            yield sent()

    rows = rows.select("toxic", "text").mapInArrow(run, "gram long, n1 long, n0 long")
    return rows.groupBy("gram").agg(F.sum("n1").alias("n1"), F.sum("n0").alias("n0"))


def shared_backoff(grams: np.ndarray, discount: float = DISCOUNT) -> np.ndarray:
    """P(last byte | the ORDER - 2 before it) of each n-gram, by Kneser-Ney: below the highest
    order an n-gram counts once for each byte that comes before it, in either class, and every
    order leaves a discounted share to the next, the last to a uniform one."""
    levels, current = [], grams
    for m in range(ORDER - 1, 0, -1):
        tails, of, joins = np.unique(current & np.uint64((1 << 8 * m) - 1), return_inverse=True, return_counts=True)
        levels.append((tails, of, joins))
        current = tails
    prob = None
    for depth in range(len(levels) - 1, -1, -1):
        tails, _, joins = levels[depth]
        _, stem = np.unique(tails >> np.uint64(8), return_inverse=True)
        total, kinds = np.bincount(stem, weights=joins), np.bincount(stem)
        lower = 1 / LETTERS if prob is None else prob[levels[depth + 1][1]]
        prob = (joins - discount + discount * kinds[stem] * lower) / total[stem]
    return prob[levels[0][1]]


def ratio_model(grams: np.ndarray, n1: np.ndarray, n0: np.ndarray) -> RatioModel:
    """Interpolated Kneser-Ney for each class over the shared lower orders. The ratio of an
    unseen letter is that of the two classes' spare masses, as the lower order is the same."""
    if not len(grams):
        none = np.zeros(0, dtype=np.float32)
        return RatioModel(grams, none, grams, none)
    contexts, of = np.unique(grams >> np.uint64(8), return_inverse=True)
    shared = shared_backoff(grams)
    spare, probs = [], []
    for n in (n1, n0):
        total, kinds = np.bincount(of, weights=n), np.bincount(of, weights=n > 0)
        spare.append(np.where(total > 0, DISCOUNT * kinds / np.maximum(total, 1), 1.0))
        probs.append(np.maximum(n - DISCOUNT, 0) / np.maximum(total, 1)[of] + spare[-1][of] * shared)
    return RatioModel(grams, np.log(probs[0] / probs[1]).astype(np.float32), contexts, np.log(spare[0] / spare[1]).astype(np.float32))


def fit_ratio_model(rows: DataFrame) -> RatioModel:
    """The model of all n-grams of `rows` (toxic, text), a bounded sample of labelled texts: their
    distinct n-grams come to the driver."""
    got = columns_of(gram_counts(rows))
    grams = got["gram"].view(np.uint64)
    order = np.argsort(grams)
    return ratio_model(grams[order], got["n1"][order], got["n0"][order])


def logistic_fit(x: np.ndarray, y: np.ndarray, weight: np.ndarray, rounds: int = 100) -> tuple[float, float]:
    """Slope and offset of a weighted logistic regression on standardised x, lightly ridged."""
    mid, scale = x.mean(), max(x.std(), 1e-9)
    t = (x - mid) / scale
    a, b = 1.0, 0.0
    for _ in range(rounds):
        z = 1 / (1 + np.exp(-np.clip(a * t + b, -30, 30)))
        w = weight * z * (1 - z) + 1e-9
        g = np.array([(weight * (z - y) * t).sum() + 1e-2 * a, (weight * (z - y)).sum()])
        h = np.array([[(w * t * t).sum() + 1e-2, (w * t).sum()], [(w * t).sum(), w.sum()]])
        step = np.linalg.solve(h, g)
        step *= min(1.0, 2.0 / max(1e-12, np.abs(step).max()))
        a, b = a - step[0], b - step[1]
        if np.abs(step).max() < 1e-8:
            break
    a = max(a, 1e-6)
    return float(a / scale), float(b - a * mid / scale)


def logistic_loss(x: np.ndarray, y: np.ndarray, weight: np.ndarray, slope: float, offset: float) -> float:
    z = slope * x + offset
    return float((weight * (np.logaddexp(0, z) - y * z)).sum() / weight.sum())


def score_texts(docs: DataFrame, model: RatioModel, keep: tuple[str, ...] = ("doc_id",), shares: tuple[float, ...] | None = None) -> DataFrame:
    """`keep`, ratio, score of every row: the mean log ratio through the fitted logistic. With
    `shares`, ratio has one value for each and there is no score.

    Null, empty and letterless texts have ratio 0, so the score of a text that says nothing.
    Repeated rows are scored one by one, texts of any length whole; an empty table gives no
    row; columns named like a result may be in `docs` but not in `keep`. No shuffle; the model
    is bounded by the sample it was fitted on.
    """
    fields = ", ".join(f"`{k}` {docs.schema[k].dataType.simpleString()}" for k in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            ratio = model.mean_ratios(batch.column("text"), shares)
            own = [batch.column(k) for k in keep]
            if shares:
                yield pa.RecordBatch.from_arrays([*own, pa.array(ratio.tolist(), pa.list_(pa.float64()))], [*keep, "ratio"])
                continue
            score = 1 / (1 + np.exp(-np.clip(model.slope * ratio[:, 0] + model.offset, -40, 40)))
            yield pa.RecordBatch.from_arrays([*own, pa.array(ratio[:, 0]), pa.array(score)], [*keep, "ratio", "score"])

    more = "ratio array<double>" if shares else "ratio double, score double"
    return docs.select(*keep, *([] if "text" in keep else ["text"])).mapInArrow(run, f"{fields}, {more}")


def learn_toxicity(docs: DataFrame, labels: DataFrame, sample: dict[int, int] | None = None) -> RatioModel:
    """Fits the model on a bounded sample of the labelled rows given (about `sample` rows a
    class, chosen by a hash of the id): four fifths teach the counts, one fifth the share and the
    logistic, weighted back to the classes' own frequencies. A document labelled twice is
    toxic if either says so, an id that comes with several texts teaches them all; labels other
    than 0 and 1, unlabelled and unknown documents teach nothing, and without labels of both
    classes every text scores alike or by the counts alone."""
    sample = sample or SAMPLE
    one = labels.filter(F.col("toxic").isin(0, 1) & F.col("doc_id").isNotNull()).groupBy("doc_id").agg(F.max("toxic").cast("int").alias("toxic"))
    n_of = {r["toxic"]: r["n"] for r in one.groupBy("toxic").agg(F.count(F.lit(1)).alias("n")).collect()}
    share = {k: min(1.0, sample[k] / max(1, n_of.get(k, 0))) for k in (0, 1)}
    draw = F.pmod(F.xxhash64(F.col("doc_id").cast("string"), F.lit(9)), F.lit(1 << 20)) / F.lit(float(1 << 20))
    chosen = one.filter(draw < F.when(F.col("toxic") == 1, share[1]).otherwise(share[0])).withColumn("fold", F.pmod(F.xxhash64(F.lit(3), F.col("doc_id").cast("string")), F.lit(5)))
    rows = docs.select("doc_id", "text").join(F.broadcast(chosen), "doc_id")
    model = fit_ratio_model(rows.filter("fold > 0"))
    held = score_texts(rows.filter("fold = 0"), model, ("toxic", "text"), TOXIC_SHARES).select("toxic", "ratio").toArrow()
    y = held.column("toxic").to_numpy().astype(float)
    if len(np.unique(y)) == 2:
        weight = np.where(y == 1, 1 / share[1], 1 / share[0])
        fits = []
        for value, x in zip(TOXIC_SHARES, np.array(held.column("ratio").to_pylist()).T, strict=True):
            slope, offset = logistic_fit(x, y, weight)
            fits.append((logistic_loss(x, y, weight, slope, offset), value, slope, offset))
        _, model.share, model.slope, model.offset = min(fits)
    return model


def op2_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs, labels = table(spark, sf_dir, "documents"), table(spark, sf_dir, "labels")
    model = learn_toxicity(docs, labels.filter(id_remainder(F.col("doc_id"), 3) != 1))
    scored = score_texts(docs, model)
    return scored.select("doc_id", (id_remainder(F.col("doc_id"), 3) == 1).alias("held_out"), "score", F.when(F.col("score") >= 0.7, 1).otherwise(0).alias("predicted"))
