"""Token counts: batch encoding in Arrow functions that return lengths only.

Documents come as Arrow batches. Each text is cut at safe boundaries into pieces, pieces are dealt into calls
of about the same number of bytes, and only counts leave the encoder, so memory is bounded by one Arrow batch and
one call however long a text is. With a tokenizer that drops white space every gap between words is a safe
boundary: pieces are words, and a word's length is kept (in a bounded table), so equal words are encoded once.
With others, long texts are cut between two ASCII letters and a blank; SentencePiece texts are not cut.

Defined cases: a null text counts as empty (0 bytes, 0 tokens); repeated rows are counted row
by row; a null id stays null; an empty table gives an empty table; other columns are not read.
"""

from __future__ import annotations

from collections.abc import Callable, Iterator

import pyarrow as pa
import pyarrow.compute  # noqa: F401
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm.common import rows_of, split_safely, texts
from bagview.llm.packing import plain_words

SCHEMA = "doc_id long, n_bytes long, n_tokens long"


def load_counter(path: str) -> tuple[Callable[[list[str]], list[int]], bool]:
    """(function from texts to lengths, whether texts may be cut at safe boundaries)."""
    if path.endswith(".model"):
        import sentencepiece

        model = sentencepiece.SentencePieceProcessor(model_file=path)
        return (lambda batch: [len(x) for x in model.encode(batch, num_threads=1)]), False
    from tokenizers import Tokenizer

    tokenizer = Tokenizer.from_file(path)
    tokenizer.no_padding()
    tokenizer.no_truncation()
    return (lambda batch: [len(x) for x in tokenizer.encode_batch_fast(batch, add_special_tokens=False)]), True


def drops_white_space(path: str) -> bool:
    """Whether the tokenizer splits at white space and encodes none of it."""
    if path.endswith(".model"):
        return False
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(path)
    bare = [t.encode(x, add_special_tokens=False).ids for x in ("word", "Word word", " word \n\n word ")]
    return bare[2] == bare[0] * 2 == bare[1] and not t.encode(" \n ", add_special_tokens=False).ids


_LENGTHS: dict[str, dict[str | bytes, int]] = {}


def count_by_words(found: list[str], known: dict[str | bytes, int], lengths: Callable[[list[str]], list[int]], call_bytes: int, most_words: int = 1_000_000) -> list[int]:
    """Tokens of each text from the lengths of its words; new words are encoded in balanced calls."""
    if len(known) > most_words:
        known.clear()
    split = [plain if (plain := plain_words(x)) is not None else x.replace("\n", " ").split(" ") for x in found]
    got = [list(map(known.get, words)) for words in split]
    new = list({w for words, n in zip(split, got, strict=True) if None in n for w, k in zip(words, n, strict=True) if k is None})
    if new:
        as_text = [w.decode("latin-1") if isinstance(w, bytes) else w for w in new]
        for call in balanced([len(x) for x in as_text], call_bytes):
            for i, n in zip(call, lengths([as_text[i] for i in call]), strict=True):
                known[new[i]] = n
        got = [[known[w] if k is None else k for w, k in zip(words, n, strict=True)] if None in n else n for words, n in zip(split, got, strict=True)]
    return list(map(sum, got))


def balanced(sizes: list[int], call_bytes: int) -> list[list[int]]:
    """Indices of pieces in calls of about ``call_bytes``: largest first into the least full call."""
    import heapq

    calls = [[] for _ in range(max(1, -(-sum(sizes) // call_bytes)))]
    heap = [(0, k) for k in range(len(calls))]
    for i in sorted(range(len(sizes)), key=lambda i: -sizes[i]):
        filled, k = heap[0]
        calls[k].append(i)
        heapq.heapreplace(heap, (filled + sizes[i], k))
    return [x for x in calls if x]


def count_by_pieces(found: list[str], lengths: Callable[[list[str]], list[int]], call_bytes: int, piece_chars: int | None) -> list[int]:
    pieces, owner = [], []
    for row, text in enumerate(found):
        for piece in split_safely(text, piece_chars) if piece_chars else [text]:
            pieces.append(piece)
            owner.append(row)
    counts = [0] * len(found)
    for call in balanced([len(x) for x in pieces], call_bytes):
        for i, n in zip(call, lengths([pieces[i] for i in call]), strict=True):
            counts[owner[i]] += n
    return counts


def count_tokens(docs: DataFrame, tokenizer_path: str, id_col: str = "doc_id", text_col: str = "text", call_bytes: int = 1 << 20, piece_chars: int = 32_768) -> DataFrame:
    """doc_id, n_bytes (UTF-8) and n_tokens of every row of ``docs``."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        lengths, cuttable = load_counter(tokenizer_path)
        known = _LENGTHS.setdefault(tokenizer_path, {"": 0}) if drops_white_space(tokenizer_path) else None
        for whole in batches:
            for batch in rows_of(whole):
                found = batch.column(1).to_pylist()
                counts = count_by_words(found, known, lengths, call_bytes) if known is not None else count_by_pieces(found, lengths, call_bytes, piece_chars if cuttable else None)
                yield pa.RecordBatch.from_arrays([batch.column(0), pa.compute.binary_length(batch.column(1).cast(pa.binary())).cast(pa.int64()), pa.array(counts, pa.int64())], names=["doc_id", "n_bytes", "n_tokens"])

    return texts(docs, id_col, text_col).mapInArrow(run, SCHEMA)


def op10_token_counts(spark: SparkSession, sf_dir: str, limit: int = 2048, tokenizer: str = "word_bpe_49k.json") -> DataFrame:
    from bagview import _tokenizer_assets

    counted = count_tokens(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path(tokenizer))
    return counted.withColumn("over_limit", F.col("n_tokens") > limit)
