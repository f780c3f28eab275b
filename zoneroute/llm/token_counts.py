"""Token counts by batch encoding inside Arrow functions, which return lengths only.

Batches for the tokenizer hold about equally many bytes of UTF-8, whatever the rows' sizes; a long text is cut where a cut can't change
a token: before a single space between two characters that are no white space. That holds for byte-level vocabularies, which
keep such a space with the word behind it; the tokenizer's own description tells whether it is one. Defined results: null or empty text counts 0;
a text without such a space is encoded whole; other columns are not read.
"""

from __future__ import annotations

import json
import os
import re
from collections.abc import Callable, Iterable, Iterator
from functools import lru_cache

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from zoneroute.llm.arrow_text import slices
from zoneroute.llm.session_io import documents

PART_CHARS = 16_384
BATCH_BYTES = 262_144
TOKEN_LIMIT = 1024
_SAFE = re.compile(r"(?<=\S) (?=\S)")


def safe_parts(text: str, size: int = PART_CHARS) -> list[str]:
    """Pieces of at least ``size`` characters (but the last) whose token counts add up to the text's."""
    parts, begin = [], 0
    while len(text) - begin > size:
        found = _SAFE.search(text, begin + size)
        if not found:
            break
        parts.append(text[begin : found.start()])
        begin = found.start()
    parts.append(text[begin:])
    return parts


def byte_level(path: str) -> bool:
    """Whether a description in JSON is of byte-level BPE that splits by the usual pattern and neither strips nor normalises texts."""
    if not path.endswith(".json"):
        return False
    with open(path, encoding="utf-8") as file:
        spec = json.load(file)
    splitter = spec.get("pre_tokenizer") or {}
    plain = not spec.get("normalizer") and not any(t.get("lstrip") or t.get("rstrip") or " " in t.get("content", "") for t in spec.get("added_tokens") or [])
    return plain and spec.get("model", {}).get("type") == "BPE" and splitter.get("type") == "ByteLevel" and splitter.get("use_regex", True)


@lru_cache(maxsize=4)
def _counter(path: str) -> tuple[Callable[[list[str]], list[int]], bool]:
    """Counts of a list of texts, and whether long texts may be cut."""
    if path.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        return lambda texts: [len(ids) for ids in model.encode(texts, num_threads=1)], False
    os.environ["TOKENIZERS_PARALLELISM"] = "false"
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    tokenizer.no_truncation()
    tokenizer.no_padding()
    return lambda texts: [len(e) for e in tokenizer.encode_batch_fast(texts, add_special_tokens=False)], byte_level(path)


def count_tokens(df: DataFrame, path: str, text: str = "text", key: str = "doc_id", split: bool | None = None) -> DataFrame:
    """key, n_tokens. ``split``: cut long texts; by default only for byte-level vocabularies, where it is exact."""

    def run(batches: Iterable[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        count, exact = _counter(path)
        cutting = exact if split is None else split
        for batch in slices(batches, text):
            totals = np.zeros(batch.num_rows, np.int64)
            waiting: list[str] = []
            rows: list[int] = []
            held = 0

            def flush() -> None:
                np.add.at(totals, rows, count(waiting))
                waiting.clear()
                rows.clear()

            for row, value in enumerate(batch.column(text).to_pylist()):
                for part in (safe_parts(value) if cutting else [value]) if value else []:
                    waiting.append(part)
                    rows.append(row)
                    held += len(part.encode("utf-8", "replace"))
                    if held >= BATCH_BYTES:
                        flush()
                        held = 0
            if waiting:
                flush()
            yield pa.RecordBatch.from_arrays([batch.column(key), *(c for c in batch.columns[2:]), pa.array(totals)], names=[key, *batch.schema.names[2:], "n_tokens"])

    frame = df.select(key, text, F.coalesce(F.octet_length(text), F.lit(0)).cast("long").alias("n_bytes"))
    kind = dict(df.dtypes)[key]
    return frame.mapInArrow(run, f"`{key}` {kind}, n_bytes long, n_tokens long")


def op5_token_counts(spark: SparkSession, sf_dir: str) -> DataFrame:
    from zoneroute import _tokenizer_assets

    counted = count_tokens(documents(spark, sf_dir), str(_tokenizer_assets.path("byte_bpe_50k.json")))
    return counted.select("doc_id", "n_bytes", "n_tokens", (F.col("n_tokens") > TOKEN_LIMIT).alias("over_limit"))
