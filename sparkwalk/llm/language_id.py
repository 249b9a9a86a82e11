"""Language identification by inference of multilingual mixtures."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import regex
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkwalk.llm.common import columns_of, id_remainder, table
from sparkwalk.llm.textkernel import CHUNK_BYTES, text_chunks

BUCKETS = 1 << 16
SAMPLE_PER_LANGUAGE = 3000
SMOOTHING = 0.3
ROUNDS, REFINE_ROUNDS = 8, 6
MIXED_FROM = 0.03  # a share from which a second language is tested
LETTER = regex.compile(r"\p{L}")
#: Folded bytes: capitals to small letters, the rest of ASCII to 0, other bytes as they are.
_FOLD = np.array([c + 32 if 65 <= c <= 90 else c if c >= 128 or 97 <= c <= 122 else 0 for c in range(256)], dtype=np.uint32)


def ngram_features(column: pa.Array) -> Iterator[tuple[int, np.ndarray, np.ndarray]]:
    """(row, bucket ids, counts) of hashed byte trigrams whose middle byte is of a letter."""
    for at, end, data, offsets in text_chunks(column):
        if end == at + 1 and len(data) > 2 * CHUNK_BYTES:  # a long text: in stretches, each with its neighbours
            total = np.zeros(BUCKETS, dtype=np.int64)
            for a in range(0, len(data), CHUNK_BYTES):
                code, inside = _trigrams(data[max(0, a - 1) : a + CHUNK_BYTES + 1])
                own = slice(min(a, 1), min(a, 1) + min(CHUNK_BYTES, len(data) - a))
                total += np.bincount(code[own][inside[own]], minlength=BUCKETS)
            ids = np.flatnonzero(total)
            if len(ids):
                yield at, ids, total[ids]
            continue
        code, inside = _trigrams(data)
        for i in range(end - at):
            a, b = offsets[i], offsets[i + 1]
            own = code[a:b][inside[a:b]]
            if len(own) > 4000:
                counts = np.bincount(own, minlength=BUCKETS)
                ids = np.flatnonzero(counts)
                yield at + i, ids, counts[ids]
            elif len(own):
                ids, counts = np.unique(own, return_counts=True)
                yield at + i, ids, counts


def _trigrams(data: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """The bucket of the trigram about each byte, and whether that byte is of a letter."""
    padded = np.zeros(len(data) + 2, dtype=np.uint32)
    padded[1:-1] = _FOLD[data]
    code = (padded[:-2] << np.uint32(16)) | (padded[1:-1] << np.uint32(8)) | padded[2:]
    return ((code * np.uint32(2654435761)) >> np.uint32(16)).astype(np.int32), padded[1:-1] > 0


def profile_counts(docs: DataFrame) -> DataFrame:
    """(lang, bucket, n) over all rows of `docs`."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        sums: dict[str, np.ndarray] = {}
        for batch in batches:
            langs = batch.column("lang").to_pylist()
            for row, ids, counts in ngram_features(batch.column("text")):
                sums.setdefault(langs[row], np.zeros(BUCKETS, dtype=np.int64))[ids] += counts
        for lang, total in sums.items():
            ids = np.flatnonzero(total)
            yield pa.RecordBatch.from_arrays([pa.array([lang] * len(ids), pa.string()), pa.array(ids, pa.int32()), pa.array(total[ids], pa.int64())], ["lang", "bucket", "n"])

    rows = docs.select("lang", "text").mapInArrow(run, "lang string, bucket int, n long")
    return rows.groupBy("lang", "bucket").agg(F.sum("n").alias("n"))


def learn_profiles(docs: DataFrame, sample: int = SAMPLE_PER_LANGUAGE) -> tuple[list[str], np.ndarray]:
    """Languages in order and an array (bucket, language) of n-gram probabilities.

    About `sample` rows a language are read, chosen by a hash of the id: the profile is a
    classifier fitted on a bounded sample. Rows without text or language teach nothing. What
    reaches the driver is bounded by languages x buckets.
    """
    usable = docs.select("doc_id", "lang", "text").filter(F.col("lang").isNotNull() & F.col("text").isNotNull())
    n_of = {r["lang"]: r["n"] for r in usable.groupBy("lang").agg(F.count(F.lit(1)).alias("n")).collect()}
    if not n_of:
        return [], np.zeros((BUCKETS, 0), dtype=np.float32)
    share = docs.sparkSession.createDataFrame([(k, min(1.0, sample / v)) for k, v in n_of.items()], "lang string, share double")
    draw = F.pmod(F.xxhash64(F.coalesce(F.col("doc_id").cast("string"), F.lit("")), F.lit(5)), F.lit(1 << 20)) / F.lit(float(1 << 20))
    chosen = usable.join(F.broadcast(share), "lang").filter(draw < F.col("share"))
    got = columns_of(profile_counts(chosen))
    langs = sorted(n_of)
    counts = np.zeros((BUCKETS, len(langs)))
    counts[got["bucket"], [langs.index(x) for x in got["lang"]]] = got["n"]
    probs = (counts + SMOOTHING) / (counts.sum(axis=0) + SMOOTHING * BUCKETS)
    return langs, probs.astype(np.float32)


def _em(p: np.ndarray, counts: np.ndarray, doc_of: np.ndarray, starts: np.ndarray, n: np.ndarray, share: np.ndarray, rounds: int) -> tuple[np.ndarray, np.ndarray]:
    """Shares after `rounds` of expectation-maximisation, and the log-likelihoods under them."""
    for _ in range(rounds):
        mixed = np.einsum("el,el->e", p, share[doc_of])
        share = share * np.add.reduceat(p * (counts / mixed)[:, None], starts, axis=0) / n[:, None]
        share /= share.sum(axis=1, keepdims=True)
    mixed = np.einsum("el,el->e", p, share[doc_of])
    return share, np.add.reduceat(counts * np.log(mixed), starts)


def infer_mixtures(features: list[tuple[np.ndarray, np.ndarray]], probs: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Language shares of each text (zero outside its selected set) and a confidence.

    All languages first share each text by EM. The candidate sets are the first k languages
    in the order of those shares; the set with the best log-likelihood less half a
    log(n-grams) for each further language wins, its shares fitted anew.
    """
    n_lang = probs.shape[1]
    ids = np.concatenate([f[0] for f in features])
    counts = np.concatenate([f[1] for f in features]).astype(np.float32)
    lens = np.array([len(f[0]) for f in features])
    starts = np.concatenate([[0], np.cumsum(lens)[:-1]])
    doc_of = np.repeat(np.arange(len(features)), lens)
    p = probs[ids]
    n = np.add.reduceat(counts, starts)
    single = np.add.reduceat(counts[:, None] * np.log(p), starts, axis=0)
    share, _ = _em(p, counts, doc_of, starts, n, np.full((len(features), n_lang), 1 / n_lang, dtype=np.float32), ROUNDS)
    best = np.zeros_like(share)
    best[np.arange(len(features)), single.argmax(axis=1)] = 1
    value = single.max(axis=1)
    order = np.argsort(-share, axis=1, kind="stable")
    unsure = np.flatnonzero(np.sort(share, axis=1)[:, -2] >= MIXED_FROM) if n_lang > 1 else []
    if len(unsure):
        take = np.isin(doc_of, unsure)
        p2, c2, d2 = p[take], counts[take], np.searchsorted(unsure, doc_of[take])
        s2 = np.concatenate([[0], np.cumsum(lens[unsure])[:-1]])
        for k in range(2, n_lang + 1):
            mask = np.zeros((len(unsure), n_lang), dtype=np.float32)
            np.put_along_axis(mask, order[unsure][:, :k], 1, axis=1)
            start = share[unsure] * mask + mask * 1e-3
            fitted, like = _em(p2, c2, d2, s2, n[unsure], start / start.sum(axis=1, keepdims=True), REFINE_ROUNDS)
            score = like - 0.5 * (k - 1) * np.log(n[unsure] + 1)
            better = score > value[unsure]
            value[unsure[better]] = score[better]
            best[unsure[better]] = fitted[better]
            if not (share[unsure][:, :] > MIXED_FROM).sum(axis=1).max() > k:
                break
    top = best.argmax(axis=1)
    rest = single.copy()
    rest[np.arange(len(features)), top] = -np.inf
    gap = np.clip(value - (rest.max(axis=1) if n_lang > 1 else -np.inf), -30, 30)
    return best, best.max(axis=1) / (1 + np.exp(-gap))


def predict(texts: pa.Array, langs: list[str], probs: np.ndarray) -> tuple[list[str], list[float], list[list[str]]]:
    """Prediction, score and selected set (by falling share) of every text of an Arrow column."""
    n = len(texts)
    pred, score, sets = ["und"] * n, [0.0] * n, [[] for _ in range(n)]

    def settle(rows: list[int], feats: list) -> None:
        best, sure = infer_mixtures(feats, probs)
        for i, b, s in zip(rows, best, sure, strict=True):
            pred[i], score[i] = langs[int(b.argmax())], float(min(max(s, 0.0), 1.0))
            sets[i] = [langs[j] for j in np.argsort(-b, kind="stable") if b[j] > 0]

    rows: list[int] = []
    feats: list = []
    held = 0
    for row, ids, counts in ngram_features(texts) if langs else ():
        if LETTER.search(texts[row].as_py()):
            rows.append(row)
            feats.append((ids, counts))
            held += len(ids)
            if held > 300_000:
                settle(rows, feats)
                rows, feats, held = [], [], 0
    if rows:
        settle(rows, feats)
    return pred, score, sets


def identify(docs: DataFrame, langs: list[str], probs: np.ndarray, keep: tuple[str, ...] = ("doc_id",), shares: bool = False) -> DataFrame:
    """`keep`, lang_pred, score and, if asked, `langs` (the selected set by falling share).

    A text that is null or has no letter is `und` with score 0, as is every text when no
    language was learned. Ties go to the first language in code point order. Repeated rows
    are judged one by one, texts of any length whole; an empty table gives no row; other
    columns are ignored unless kept, and none that is kept may be called like a result. No
    shuffle: the profiles, bounded by languages x 65,536, go with the task.
    """
    fields = ", ".join(f"`{k}` {docs.schema[k].dataType.simpleString()}" for k in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pred, score, sets = predict(batch.column("text"), langs, probs)
            cols = [*(batch.column(k) for k in keep), pa.array(pred, pa.string()), pa.array(score, pa.float64())]
            if shares:
                cols.append(pa.array(sets, pa.list_(pa.string())))
            yield pa.RecordBatch.from_arrays(cols, [*keep, "lang_pred", "score", "langs"][: len(cols)])

    schema = f"{fields}, lang_pred string, score double" + (", langs array<string>" if shares else "")
    return docs.select(*keep, *([] if "text" in keep else ["text"])).mapInArrow(run, schema)


def keep_identified(docs: DataFrame, langs: list[str], probs: np.ndarray) -> DataFrame:
    """The rows of `docs`, with all their columns, whose language can be told: not those whose
    text is null, empty or without a letter. Repeated rows are judged one by one; where no
    language was learned, and from an empty table, nothing is left."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            pred, _, _ = predict(batch.column("text"), langs, probs)
            yield batch.filter(pa.array([p != "und" for p in pred], pa.bool_()))

    return docs.mapInArrow(run, docs.schema)


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    langs, probs = learn_profiles(docs.filter(id_remainder(F.col("doc_id"), 4) != 2))
    found = identify(docs, langs, probs)
    return found.select("doc_id", (id_remainder(F.col("doc_id"), 4) == 2).alias("held_out"), "lang_pred", "score")
