"""Token counts: Arrow batches are encoded and only lengths come back."""

from __future__ import annotations

from collections.abc import Iterable, Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents, ids_and_text, slices, texts_of
from .tokens import LowerWordLengths, tokenizer_path

TOKEN_LIMIT = 2048


def count_tokens(docs: DataFrame, token_limit: int = TOKEN_LIMIT, tokenizer: str | None = None) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row of docs.

    Rows go to the encoder in slices of equal bytes, and a long text that must be
    encoded by the library as a whole is cut at white space before an ASCII word.
    Null text counts as empty (0 bytes, 0 tokens); null doc_id stays null; a
    repeated row gives a row each; other columns are not read; an empty table
    gives an empty result. ``tokenizer`` is the path of the vocabulary file.
    """

    def lengths(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        encoder = LowerWordLengths(tokenizer or tokenizer_path("word_bpe_49k.json"))
        for part in slices(batches):
            texts = texts_of(part)
            sizes = [len(t.encode()) for t in texts]
            yield pa.RecordBatch.from_arrays([part.column("doc_id"), pa.array(sizes, pa.int64()), pa.array(encoder.count(texts), pa.int64())], ["doc_id", "n_bytes", "n_tokens"])

    counted = ids_and_text(docs).mapInArrow(lengths, "doc_id long, n_bytes long, n_tokens long")
    return counted.withColumn("over_limit", F.col("n_tokens") > token_limit)


def op8_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    return count_tokens(documents(spark, sf_dir))
