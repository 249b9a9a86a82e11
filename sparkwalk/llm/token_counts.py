"""Token counts of whole texts by a public tokenizer's library."""

from __future__ import annotations

import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from sparkwalk.llm.common import table

BATCH_BYTES = 1 << 20
#: Between two visible characters a lone space always begins a word of a byte-level pre-tokenizer.
SAFE_CUT = re.compile(r"(?<=\S)(?= \S)")
PIECE_COST = 100  # of a remembered piece besides its characters
_UNSAFE_SPACE = re.compile(r"\s | \s|^ | $")
MOST_HELD = 64 << 20  # characters of pieces whose counts a task remembers


def safe_pieces(text: str) -> tuple[str, list[str]]:
    """The text's first piece and the others without their leading space, cut at every safe
    boundary: the pieces' token counts add up to the text's."""
    if _UNSAFE_SPACE.search(text):
        first, *rest = SAFE_CUT.split(text)
        return first, [p[1:] for p in rest]
    first, *rest = text.split(" ")
    return first, rest


def byte_batches(pieces: list[str], limit: int = BATCH_BYTES) -> Iterator[list[str]]:
    """Batches of about equal size in characters, whatever the lengths of the pieces."""
    batch: list[str] = []
    held = 0
    for piece in pieces:
        batch.append(piece)
        held += len(piece) + 8
        if held >= limit:
            yield batch
            batch, held = [], 0
    if batch:
        yield batch


class PieceCounter:
    """Counts texts by their pieces, encoding each distinct piece once while it is remembered."""

    def __init__(self, encode, pieces: bool = True):
        self.encode, self.pieces = encode, pieces
        self.whole: dict[str, int] = {}
        self.spaced: dict[str, int] = {}
        self.size = 0

    def _learn(self, held: dict[str, int], wanted: set[str], lead: str) -> None:
        for batch in byte_batches([p for p in wanted if p not in held]):
            held.update(zip(batch, self.encode([lead + p for p in batch]), strict=True))
            self.size += sum(map(len, batch)) + PIECE_COST * len(batch)

    def count(self, texts: list[str]) -> list[int]:
        if not self.pieces:
            return [n for batch in byte_batches(texts) for n in self.encode(batch)]
        if self.size > MOST_HELD:
            self.whole.clear()
            self.spaced.clear()
            self.size = 0
        cut = [safe_pieces(t) for t in texts]
        self._learn(self.whole, {first for first, _ in cut}, "")
        self._learn(self.spaced, set().union(*(rest for _, rest in cut)), " ")
        return [self.whole[first] + sum(map(self.spaced.__getitem__, rest)) for first, rest in cut]


def text_groups(texts: list[str], limit: int = 4 * BATCH_BYTES) -> Iterator[list[str]]:
    return byte_batches(texts, limit)


def encoder(name: str, load: str | None = None):
    """A function from texts to token counts by the library that reads `name`."""
    import os

    from sparkwalk import _tokenizer_assets

    path = load or _tokenizer_assets.path(name)
    if name.endswith(".json"):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        tok = Tokenizer.from_file(path)
        tok.no_truncation()
        tok.no_padding()
        return lambda texts: [len(e) for e in tok.encode_batch_fast(texts, add_special_tokens=False)]
    if name.endswith(".model"):
        import sentencepiece

        sp = sentencepiece.SentencePieceProcessor(model_file=path)
        return lambda texts: [len(x) for x in sp.encode(texts, num_threads=1)]
    raise ValueError(name)


def count_tokens(docs: DataFrame, tokenizer: str = "byte_bpe_50k.json", path: str | None = None, limit: int = 512, keep: tuple[str, ...] = ("doc_id",)) -> DataFrame:
    """`keep`, n_bytes, n_tokens, over_limit of every row; lengths alone leave the workers.

    Null and empty texts have 0 tokens, an empty table gives no row, and a column that is called
    like a result may be in `docs` but not in `keep`. Texts are cut at safe boundaries and their distinct
    pieces encoded in batches of even bytes (byte-level tokenizers only; others encode a text
    whole). No shuffle; repeated rows are counted one by one; other columns are ignored
    unless kept.
    """
    fields = ", ".join(f"`{k}` {docs.schema[k].dataType.simpleString()}" for k in keep)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        counter = PieceCounter(encoder(tokenizer, path), tokenizer.startswith("byte_bpe"))
        for batch in batches:
            texts = [t or "" for t in batch.column("text").to_pylist()]
            counts = [n for group in text_groups(texts) for n in counter.count(group)]
            n_bytes = [len(t.encode()) for t in texts]
            more = [pa.array(n_bytes, pa.int64()), pa.array(counts, pa.int64()), pa.array([c > limit for c in counts], pa.bool_())]
            yield pa.RecordBatch.from_arrays([*(batch.column(k) for k in keep), *more], [*keep, "n_bytes", "n_tokens", "over_limit"])

    return docs.select(*keep, F.col("text").cast("string").alias("text")).mapInArrow(run, f"{fields}, n_bytes long, n_tokens long, over_limit boolean")


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(table(spark, sf_dir, "documents"))
