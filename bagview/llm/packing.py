"""Packing of token sequences: shortest-pack-first over the histogram of lengths.

Texts are encoded once into pieces of at most ``capacity`` ids. The histogram of piece lengths
(at most ``capacity`` entries, whatever the input) goes to the driver, which places lengths
longest first, each on the pattern with most room, and keeps how often each pattern occurs.
Patterns are then joined back by rank: the r-th piece of a length takes the r-th place
that the patterns hold for that length.

Ranks come from windows over (length, salt), so no length, however common, meets in one task.
The table of places depends on ``capacity`` and the set of lengths, not on the number of rows.

Defined cases: a null text is empty and still holds its end id; a repeated row is packed again;
an empty table gives an empty table; other columns are not read. A text longer than
``capacity`` is cut after every ``capacity`` ids.
"""

from __future__ import annotations

import json
import re
import sys
import zlib
from array import array
from collections import defaultdict
from collections.abc import Iterator
from itertools import pairwise

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark.sql import DataFrame, SparkSession, Window
from pyspark.sql import functions as F
from pyspark.sql import types as T

from bagview.llm.common import durable, keep_tables, rows_of, texts

PIECES = "doc_id long, start long, length long, ids_crc32 long, doc_tokens long"
PLACES = T.StructType([T.StructField(n, T.LongType(), False) for n in ("p_length", "p_first", "p_count", "p_sequence", "p_offset")])
_WORDS: dict[str, WordIds] = {}


def _le32(ids: list[int]) -> bytes:
    got = array("I", ids)
    if sys.byteorder == "big":
        got.byteswap()
    return got.tobytes()


def _tables() -> tuple[bytes, bytes]:
    """Latin-1 bytes as kinds (blank, word, stop, other mark), and in lower case with blanks for line ends and tabs."""
    kinds, lower = bytearray(256), bytearray(256)
    for b in range(256):
        c = chr(b)
        kinds[b] = ord(" " if c in " \t\n\r\x0b\x0c\x85\xa0" else "a" if c.isalnum() else "." if c in ".," else "#")
        lower[b] = 32 if b in (9, 10, 13) else ord(c.lower())
    return bytes(kinds), bytes(lower)


_KINDS, _LOWER = _tables()


def plain_words(text: str) -> list[bytes] | None:
    """Words of a Latin-1 text in lower case, each full stop and comma with what follows it apart from
    what stands before it; None where a stop touches another mark, as the two are then one pre-token."""
    try:
        data = text.encode("latin-1")
    except UnicodeEncodeError:
        return None
    kinds = data.translate(_KINDS)
    if b".." in kinds or b"#." in kinds or b".#" in kinds or b"<|" in data:
        return None
    return data.translate(_LOWER).replace(b".", b" .").replace(b",", b" ,").split()


#: Normalizer and pre-tokenizer of the tokenizers whose texts are cut at marks and digits too; those of others are cut at blanks only.
_KNOWN = (
    {"type": "Sequence", "normalizers": [{"type": "NFC"}, {"type": "Replace", "pattern": {"Regex": r"\s+"}, "content": " "}, {"type": "Lowercase"}]},
    {"type": "Sequence", "pretokenizers": [
        {"type": "Split", "pattern": {"Regex": r"'s|'t|'re|'ve|'m|'ll|'d|[\p{L}]+|[\p{N}]|[^\s\p{L}\p{N}]+"}, "behavior": "Removed", "invert": True},
        {"type": "ByteLevel", "add_prefix_space": False, "trim_offsets": True, "use_regex": False},
    ]},
)
_BLANK, _LETTER, _MARK, _DIGIT, _OTHER, _APOSTROPHE = range(6)


def _classes() -> tuple[np.ndarray, np.ndarray]:
    """The class of each byte, and whether a pre-token ends between two classes (first times 8, plus second) whatever stands around them.

    Bytes beyond ASCII are cut from nothing but blanks, as they may be letters, marks or accents of what
    stands before them; so is an apostrophe from a letter after it. The letters of Latin-1 are found later."""
    classes = np.full(256, _MARK, np.uint8)
    for b in range(128):
        c = chr(b)
        if c in " \t\n\r\x0b\x0c":
            classes[b] = _BLANK
        elif c.isalnum():
            classes[b] = _LETTER if c.isalpha() else _DIGIT
    classes[128:] = _OTHER
    classes[ord("'")] = _APOSTROPHE
    ends = np.zeros(64, bool)
    for a in range(6):
        for b in range(6):
            if _BLANK in (a, b):
                ends[8 * a + b] = a != b
            elif _OTHER not in (a, b):
                ends[8 * a + b] = _DIGIT in (a, b) or (a == _LETTER) != (b == _LETTER) and (a, b) != (_APOSTROPHE, _LETTER)
    return classes, ends


_CLASSES, _ENDS = _classes()
_SMALL = bytes(b + 32 if 65 <= b <= 90 else b for b in range(256))
#: Words of small letters of Latin-1 in UTF-8: normalizing changes nothing in them, and each is one pre-token.
_BARE = re.compile(rb"(?:[a-z]|\xc3[\x9f-\xb6\xb8-\xbf])+").fullmatch


def cut_words(texts: pa.Array, at_marks: bool = True) -> tuple[pa.Array, np.ndarray]:
    """Words (binary, no blanks in them) of all texts in order, and where each text's begin and end among them.

    Pre-tokens never reach over the end of a word. Latin-1 texts come in lower case. A text that may
    hold a special token, and any if not ``at_marks``, is left as it is and cut at blanks only."""
    texts = pa.concat_arrays([texts.cast(pa.binary())])
    edges = np.frombuffer(texts.buffers()[1], np.int32)[texts.offset : texts.offset + len(texts) + 1]
    whole = bytes(memoryview(texts.buffers()[2] or b"")[edges[0] : edges[-1]])
    edges = edges - edges[0]
    if not whole:
        return pa.array([], pa.binary()), np.zeros(len(edges), np.int64)
    raw = np.frombuffer(whole, np.uint8)
    data = np.frombuffer(bytearray(whole.translate(_SMALL)), np.uint8)
    classes = _CLASSES[raw]
    lead = np.flatnonzero(raw == 0xC3)
    lead = lead[(raw[lead + 1] != 0x97) & (raw[lead + 1] != 0xB7)]  # the signs of times and division
    classes[lead] = classes[lead + 1] = _LETTER
    capital = lead[raw[lead + 1] < 0x9F] + 1
    data[capital] = raw[capital] + 32

    def texts_at(places: np.ndarray) -> list[tuple[int, int]]:
        return [(edges[k], edges[k + 1]) for k in np.unique(np.searchsorted(edges, places, "right") - 1).tolist()]

    bare = texts_at(np.array([m.start() for m in re.finditer(rb"<\|", whole)], np.int64)) if at_marks else [(0, len(raw))]
    for a, b in bare + texts_at(np.flatnonzero(raw >= 0xC4)):
        data[a:b] = raw[a:b]
    for a, b in bare:
        classes[a:b][classes[a:b] != _BLANK] = _OTHER
    starts = np.empty(len(raw), bool)
    np.take(_ENDS, classes[:-1] << 3 | classes[1:], out=starts[1:])
    starts[edges[:-1][edges[:-1] < len(raw)]] = True
    kept = classes != _BLANK
    starts &= kept
    among = np.searchsorted(np.flatnonzero(starts), edges)
    data = data[kept]
    offsets = np.append(np.flatnonzero(starts[kept]), len(data)).astype(np.int32)
    return pa.Array.from_buffers(pa.binary(), len(offsets) - 1, [None, pa.py_buffer(offsets), pa.py_buffer(data)]), among


class WordIds:
    """Ids of texts by a tokenizer that drops white space: equal words are encoded once.

    Texts are cut into words by column, and the different words of a batch are looked up once. Words
    never share a pre-token, so the ids of a text are its words' ids in order. The table of
    words is bounded.
    """

    def __init__(self, path: str, most_words: int = 1_000_000) -> None:
        import os

        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer, pre_tokenizers

        self.tokenizer = Tokenizer.from_file(path)
        self.tokenizer.no_padding()
        self.tokenizer.no_truncation()
        steps = self.tokenizer.normalizer, self.tokenizer.pre_tokenizer
        self.at_marks = tuple(json.loads(x.__getstate__()) if x else None for x in steps) == _KNOWN
        #: The same merges for bare words between blanks, without the steps that change nothing in these.
        self.bare = Tokenizer(self.tokenizer.model)
        self.bare.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
        vocabulary = self.tokenizer.get_vocab()
        self.ends_word = np.zeros(max(vocabulary.values()) + 1, bool)
        self.ends_word[[i for s, i in vocabulary.items() if s.endswith("</w>")]] = True
        self.most = most_words
        self.known: dict[bytes, bytes] = {}

    def encode(self, batch: list[str] | pa.Array) -> list[bytes]:
        """Little-endian unsigned 32-bit ids of each text."""
        words, among = cut_words(pa.array(batch, pa.string()) if isinstance(batch, list) else batch, self.at_marks)
        if not len(words):
            return [b""] * len(batch)
        coded = words.dictionary_encode()
        different = pc.binary_join(pa.ListArray.from_arrays(pa.array([0, len(coded.dictionary)], pa.int32()), coded.dictionary), b" ")[0].as_py().split(b" ")
        if len(self.known) > self.most:
            self.known.clear()
        ids = list(map(self.known.get, different))
        new = [w for w, x in zip(different, ids, strict=True) if x is None]
        if new:
            self._learn(new)
            ids = list(map(self.known.get, different))
        taken = pa.array(ids, pa.large_binary()).take(coded.indices)
        edges = np.frombuffer(taken.buffers()[1], np.int64)[among].tolist()
        data = memoryview(taken.buffers()[2] or b"")
        return [bytes(data[a:b]) for a, b in pairwise(edges)]

    def _encode_joined(self, words: list[bytes]) -> list[bytes]:
        """Many bare words are encoded as one text and parted where a token ends a word.
        Where the number of word ends is another, all words of that text are given back."""
        left = []
        for i in range(0, len(words), 512):
            part = words[i : i + 512]
            ids = np.array(self.bare.encode_batch_fast([b" ".join(part).decode()], add_special_tokens=False)[0].ids, "<u4")
            ends = np.flatnonzero(self.ends_word[ids]) + 1
            if len(ends) == len(part) and ends[-1] == len(ids):
                data, at = ids.tobytes(), 0
                for word, end in zip(part, (4 * ends).tolist(), strict=True):
                    self.known[word] = data[at:end]
                    at = end
            else:
                left += part
        return left

    def _learn(self, new: list[bytes]) -> None:
        if self.at_marks:
            bare: list[bytes] = []
            others: list[bytes] = []
            for w in new:
                (bare if _BARE(w) else others).append(w)
            new = others + self._encode_joined(bare)
        for i in range(0, len(new), 8192):
            part = new[i : i + 8192]
            for word, e in zip(part, self.tokenizer.encode_batch_fast([w.decode() for w in part], add_special_tokens=False), strict=True):
                self.known[word] = _le32(e.ids)


def worker_words(path: str, most_words: int) -> WordIds:
    """The one that this worker keeps between tasks."""
    keep_tables("packing", _WORDS.clear)
    if path not in _WORDS:
        _WORDS[path] = WordIds(path, most_words)
    _WORDS[path].most = most_words
    return _WORDS[path]


def piece_table(docs: DataFrame, tokenizer_path: str, end_id: int, capacity: int, id_col: str = "doc_id", text_col: str = "text", most_words: int = 1_000_000) -> DataFrame:
    """One row per piece of at most ``capacity`` ids; ids themselves stay in the worker, whose table of words has ``most_words`` entries."""
    tail = end_id.to_bytes(4, "little")

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        words = worker_words(tokenizer_path, most_words)
        for whole in batches:
            for batch in rows_of(whole):
                out: list[list] = [[], [], [], [], []]
                for doc_id, ids in zip(batch.column(0).to_pylist(), words.encode(batch.column(1)), strict=True):
                    ids += tail
                    for at in range(0, len(ids), 4 * capacity):
                        part = ids[at : at + 4 * capacity]
                        for column, value in zip(out, (doc_id, at // 4, len(part) // 4, zlib.crc32(part), len(ids) // 4), strict=True):
                            column.append(value)
                yield pa.RecordBatch.from_arrays([pa.array(x, pa.int64()) for x in out], names=["doc_id", "start", "length", "ids_crc32", "doc_tokens"])

    return texts(docs, id_col, text_col).mapInArrow(run, PIECES)


def plan_patterns(histogram: dict[int, int], capacity: int) -> list[tuple[int, tuple[int, ...]]]:
    """(how often, lengths in order) of each pattern, shortest pack first.

    Lengths are placed longest first. Open patterns are kept by the room they have left; the one
    with most room (the shortest pack) takes the next length if it fits, as often as both last.
    """
    import heapq

    open_by_room: dict[int, list[list]] = defaultdict(list)
    rooms: list[int] = []
    done: list[tuple[int, tuple[int, ...]]] = []

    def put(room: int, times: int, pattern: tuple) -> None:
        if not room:
            done.append((times, pattern))
            return
        if not open_by_room[room]:
            heapq.heappush(rooms, -room)
        open_by_room[room].append([times, pattern])

    for length in sorted(histogram, reverse=True):
        left = histogram[length]
        while left and rooms and -rooms[0] >= length:
            room = -rooms[0]
            times, pattern = open_by_room[room].pop()
            if not open_by_room[room]:
                heapq.heappop(rooms)
            used = min(times, left)
            left -= used
            if times > used:
                put(room, times - used, pattern)
            put(room - length, used, (pattern, length))
        if left:
            put(capacity - length, left, ((), length))
    done += [(times, pattern) for room in open_by_room.values() for times, pattern in room]
    return [(times, _unfold(pattern)) for times, pattern in done]


def _unfold(pattern: tuple) -> tuple[int, ...]:
    out = []
    while pattern:
        pattern, length = pattern
        out.append(length)
    return tuple(reversed(out))


def places(patterns: list[tuple[int, tuple[int, ...]]]) -> list[tuple[int, int, int, int, int]]:
    """(length, first rank, number of ranks, first sequence, offset in it) of every place."""
    taken: dict[int, int] = defaultdict(int)
    out, sequence = [], 0
    for times, lengths in patterns:
        offset = 0
        for length in lengths:
            out.append((length, taken[length], times, sequence, offset))
            taken[length] += times
            offset += length
        sequence += times
    return out


def pack(pieces: DataFrame, capacity: int, rows_per_salt: int = 500_000) -> DataFrame:
    """``pieces`` (PIECES, already durable) with sequence_id and offset."""
    spark = pieces.sparkSession
    histogram = {r["length"]: r["n"] for r in pieces.groupBy("length").agg(F.count("*").alias("n")).collect()}  # at most `capacity` rows
    salts = max(1, -(-sum(histogram.values()) // rows_per_salt))
    table = spark.createDataFrame(places(plan_patterns(histogram, capacity)), PLACES)
    salted = pieces.withColumn("salt", F.pmod(F.xxhash64("doc_id", "start", "ids_crc32"), F.lit(salts)))
    before = (
        salted.groupBy("length", "salt").agg(F.count("*").alias("n"))
        .withColumn("before", F.sum("n").over(Window.partitionBy("length").orderBy("salt")) - F.col("n"))
        .select(F.col("length").alias("b_length"), F.col("salt").alias("b_salt"), "before")
    )
    ranked = salted.withColumn("in_salt", F.row_number().over(Window.partitionBy("length", "salt").orderBy("doc_id", "start", "ids_crc32")) - 1)
    ranked = ranked.join(before, (F.col("length") == F.col("b_length")) & (F.col("salt") == F.col("b_salt"))).withColumn("rank", F.col("in_salt") + F.col("before"))
    fits = (F.col("length") == F.col("p_length")) & (F.col("rank") >= F.col("p_first")) & (F.col("rank") < F.col("p_first") + F.col("p_count"))
    return ranked.join(F.broadcast(table), fits).select(
        "doc_id", "start", "length", "ids_crc32", "doc_tokens",
        (F.col("p_sequence") + F.col("rank") - F.col("p_first")).alias("sequence_id"), F.col("p_offset").alias("offset"),
    )


def pack_documents(docs: DataFrame, tokenizer_path: str, end_id: int = 2, capacity: int = 4096, most_words: int = 1_000_000) -> DataFrame:
    return pack(durable(piece_table(docs, tokenizer_path, end_id, capacity, most_words=most_words), "pieces"), capacity)


def op6_packing(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bagview import _tokenizer_assets

    return pack_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("word_bpe_49k.json"))
