"""Token counts: batch encoding in Arrow functions that return lengths only.

Work is balanced by bytes, not rows: rows are taken in blocks of bounded text bytes.  Each text is cut at
safe boundaries - before a space that stands between two visible ASCII characters, where the vocabulary's splitting
pattern always ends one piece and begins the next - so a long text becomes many short pieces.  Each
distinct piece of a block is encoded once by the library; a text's count is the sum over its pieces.

Cases: null texts count as empty (0 bytes, 0 tokens); special strings inside texts are handled as the
library does by default (they hold no space, so no boundary falls inside one); repeated rows count alike;
an empty table gives an empty result; other input columns are ignored.
"""

from __future__ import annotations

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import kernel as K

FILE = "byte_bpe_50k.json"


def vocabulary_path(name: str) -> str:
    from termgrain import _tokenizer_assets

    return _tokenizer_assets.path(name)


def _encoder(path: str):
    cache = K.worker_cache()
    if ("tokenizer", path) not in cache:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        os.environ["RAYON_NUM_THREADS"] = "1"
        from tokenizers import Tokenizer

        cache["tokenizer", path] = Tokenizer.from_file(path)
    return cache["tokenizer", path]


def pieces(data: np.ndarray, offsets: np.ndarray) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
    """Starts, ends and rows of the pieces between safe boundaries; empty rows have none."""
    visible = np.zeros(256, dtype=bool)
    visible[33:127] = True
    is_visible = visible[data]
    cut = np.zeros(len(data) + 1, dtype=bool)
    if len(data) > 2:
        cut[1:-2] = (data[1:-1] == 32) & is_visible[:-2] & is_visible[2:]
    cut[offsets] = True
    edges = np.flatnonzero(cut)
    starts, ends = edges[:-1], edges[1:]
    return starts, ends, np.searchsorted(offsets, starts, "right") - 1


def count_tokens(texts_data: np.ndarray, offsets: np.ndarray, encoder) -> np.ndarray:
    starts, ends, row = pieces(texts_data, offsets)
    first, which = K.distinct_spans(texts_data, starts, ends)
    raw = texts_data.tobytes()
    s, e = starts[first], ends[first]
    lengths = np.empty(len(first), dtype=np.int64)
    for at in range(0, len(first), 20_000):
        batch = [raw[a:b].decode() for a, b in zip(s[at : at + 20_000].tolist(), e[at : at + 20_000].tolist(), strict=True)]
        lengths[at : at + 20_000] = [len(x) for x in encoder.encode_batch_fast(batch, add_special_tokens=False)]
    return np.bincount(row, weights=lengths[which], minlength=len(offsets) - 1).astype(np.int64)


def token_counts(docs: DataFrame, path: str | None = None, limit: int = 1024) -> DataFrame:
    """doc_id, n_bytes, n_tokens, over_limit for every row; ``path``: a vocabulary file of the tokenizers library,
    whose splitting must be byte-level."""
    path = path or vocabulary_path(FILE)

    def run(batches):
        encoder = _encoder(path)
        for rows, data, offsets in K.blocks(batches):
            n = count_tokens(data, offsets, encoder)
            yield pa.RecordBatch.from_arrays(
                [rows.column(rows.schema.get_field_index("doc_id")), pa.array(np.diff(offsets)), pa.array(n), pa.array(n > limit)], names=["doc_id", "n_bytes", "n_tokens", "over_limit"]
            )

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text")).mapInArrow(run, "doc_id long, n_bytes long, n_tokens long, over_limit boolean")
