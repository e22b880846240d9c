"""Tokenization automaton for byte-pair encoding.

A BPE vocabulary with merges in rank order determines which token may follow which: the
language of correct token sequences is regular. Its automaton is compiled merge by merge.
The states are the start and "after token t"; an arc (p, t) is present when t may follow p.
The gadget for the merge of u and v into w adds a state and arcs:

* after w everything may follow that may follow v at that moment (row of w = row of v),
* w may follow whatever u may follow at that moment (column of w = column of u),
* the arc (u, v) goes away, as the two would have been merged.

Rows and columns are shared, not copied: a state keeps the row and the column it was cloned
from and its rank, so there is one entry per token and per merge (a dense table would have
50k x 50k arcs). An arc is looked up by following the two chains of clones back to the bytes.

For texts the arcs are spelled out byte by byte and the result is made deterministic by the subset construction:
a byte state is the set of (state, place in the tree of labels) that the bytes read so far can be at. As every
string of bytes has exactly one correct token sequence, exactly one arc ends after each byte; the byte state keeps its
token. ``spell`` reads a word by one table look-up for each byte and writes the tokens back from the last byte: no search, no
way back, O(n). Entries of the table are made when they are first used; a full table is emptied. ``decode`` emits
the labels of the arcs.

Defined cases: null text is empty (no ids, empty decoded text); repeated rows are repeated;
special strings inside texts become their single id, as the library does by default; an empty table
gives an empty table; other columns are not read. Words are cached per worker up to a fixed number.
"""

from __future__ import annotations

import hashlib
import json
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession

from bagview.llm.common import rows_of, texts

SCHEMA = "doc_id long, n_tokens long, ids_sha256 string, decoded_sha256 string"
#: Fixed value: the pre-tokenizer's pattern of byte-level vocabularies of this kind.
WORDS = r"""'s|'t|'re|'ve|'m|'ll|'d| ?\p{L}+| ?\p{N}+| ?[^\s\p{L}\p{N}]+|\s+(?!\S)|\s+"""
#: Runs of white space that a cut before each blank would take apart.
_KEEP_WHOLE = re.compile(r"\s \s|\s \Z")


def printable_bytes() -> dict[str, int]:
    """Character that stands for each byte in byte-level vocabulary files."""
    direct = [*range(33, 127), *range(161, 173), *range(174, 256)]
    rest = [b for b in range(256) if b not in set(direct)]
    return {chr(b): b for b in direct} | {chr(256 + i): b for i, b in enumerate(rest)}


class Automaton:
    def __init__(self, vocabulary: dict[str, int], merges: list[tuple[str, str]], special: dict[str, int] | None = None, most_states: int = 200_000) -> None:
        as_byte = printable_bytes()
        to_bytes = lambda s: bytes(as_byte[c] for c in s)
        self.special = dict(special or {})
        self.labels: dict[int, bytes] = {i: to_bytes(s) for s, i in vocabulary.items() if s not in self.special}
        self.row_of: dict[int, int] = {}
        self.column_of: dict[int, int] = {}
        self.born: dict[int, int] = {i: -1 for i, label in self.labels.items() if len(label) == 1}
        self.cut: dict[tuple[int, int], int] = {}
        for rank, (u, v) in enumerate(merges):
            self.add_gadget(rank, vocabulary[u], vocabulary[v], vocabulary[u + v])
        self._grow_tree()
        self.most_states = most_states
        self._clear()

    def add_gadget(self, rank: int, u: int, v: int, w: int) -> None:
        self.cut.setdefault((u, v), rank)
        if w not in self.born:
            self.row_of[w], self.column_of[w], self.born[w] = v, u, rank

    def _grow_tree(self) -> None:
        """The labels of all arcs as one tree: ``child`` by node and byte, ``token`` that ends at a node, whether a node goes on."""
        self.child: dict[int, int] = {}
        self.token, self.inner = [-1], [True]
        for i, label in self.labels.items():
            if i not in self.born:
                continue
            node = 0
            for byte in label:
                self.inner[node] = True
                key = node << 8 | byte
                if key not in self.child:
                    self.child[key] = len(self.token)
                    self.token.append(-1)
                    self.inner.append(False)
                node = self.child[key]
            self.token[node] = i

    def follows(self, p: int, t: int) -> bool:
        """Whether the arc for ``t`` leaves the state after ``p``. Time runs in half steps: a cloned row predates the cut of its merge, a cloned column follows it."""
        now = 2 * len(self.cut) + 2
        born, cut = self.born, self.cut
        while True:
            rank = cut.get((p, t))
            if rank is not None and 2 * rank < now:
                return False
            if born[p] < 0 and born[t] < 0:
                return True
            if born[p] >= born[t]:
                now, p = min(now, 2 * born[p]), self.row_of[p]
            else:
                now, t = min(now, 2 * born[t] + 1), self.column_of[t]

    def _clear(self) -> None:
        """Only the start is left: no token read (-1), at the root."""
        self.states: list[tuple[int, ...]] = [(-1, 0)]
        self.known: dict[tuple[int, ...], int] = {self.states[0]: 0}
        self.ends: list[int] = [-1]
        self.next: dict[int, int] = {}

    def _transition(self, state: int, byte: int) -> int:
        """The byte state after ``byte``, entered in the table."""
        found, token, at = [], -1, self.states[state]
        for i in range(0, len(at), 2):
            node = self.child.get(at[i + 1] << 8 | byte)
            if node is None:
                continue
            t = self.token[node]
            if t >= 0 and token < 0 and (at[i] < 0 or self.follows(at[i], t)):
                token = t
            if self.inner[node]:
                found += (at[i], node)
        if token < 0:
            raise ValueError("a byte of the text has no token")
        key = (*found, token, 0)
        new = self.known.get(key)
        if new is None:
            new = self.known[key] = len(self.states)
            self.states.append(key)
            self.ends.append(token)
        self.next[state << 8 | byte] = new
        return new

    def spell(self, word: bytes) -> list[int]:
        """Ids of the one accepted path that spells ``word``."""
        if len(self.states) > self.most_states or len(self.next) > 4 * self.most_states:
            self._clear()
        step, state, tokens = self.next.get, 0, []
        for at, byte in enumerate(word):
            state = step(state << 8 | byte) or self._transition(state, byte)
            tokens.append(self.ends[state])
            if len(self.states) > 2 * self.most_states:  # a very long word: go on from the same place in an empty table
                here = self.states[state]
                self._clear()
                state = self.known[here] = 1
                self.states.append(here)
                self.ends.append(tokens[at])
                step = self.next.get
        path, at = [], len(word)
        while at:
            path.append(tokens[at - 1])
            at -= len(self.labels[path[-1]])
        return path[::-1]


class Codec:
    """Whole texts to ids and back; equal words are spelled once per worker."""

    def __init__(self, path: str, most_words: int = 600_000) -> None:
        import regex

        with open(path, encoding="utf-8") as f:
            spec = json.load(f)
        merges = [tuple(m) if isinstance(m, list) else tuple(m.split(" ")) for m in spec["model"]["merges"]]
        special = {x["content"]: x["id"] for x in spec["added_tokens"]}
        self.automaton = Automaton(spec["model"]["vocab"], merges, special)
        self.words = regex.compile(WORDS)
        self.special = re.compile("|".join(map(re.escape, sorted(special, key=len, reverse=True)))) if special else None
        labels = {**self.automaton.labels, **{i: s.encode() for s, i in special.items()}}
        self.labels = [labels.get(i, b"") for i in range(max(labels) + 1)]
        self.most, self.chunks, self.known = most_words, {}, {}

    def _chunk(self, chunk: str) -> bytes:
        out = []
        for word in self.words.findall(chunk):
            ids = self.known.get(word)
            if ids is None:
                ids = self.known[word] = b"".join([i.to_bytes(4, "little") for i in self.automaton.spell(word.encode())])
            out.append(ids)
        return b"".join(out)

    def _plain(self, text: str) -> bytes:
        if not text:
            return b""
        if _KEEP_WHOLE.search(text):
            return self._chunk(text)
        first, *rest = text.split(" ")
        chunks = self.chunks
        got = list(map(chunks.get, rest))
        try:
            return self._chunk(first) + b"".join(got)
        except TypeError:  # a chunk not met so far
            for i, ids in enumerate(got):
                if ids is None:
                    got[i] = chunks[rest[i]] = self._chunk(" " + rest[i])
        return self._chunk(first) + b"".join(got)

    def encode(self, text: str) -> bytes:
        """Little-endian unsigned 32-bit ids."""
        if len(self.chunks) + len(self.known) > self.most:
            self.chunks.clear()
            self.known.clear()
        if not self.special or not self.special.search(text):
            return self._plain(text)
        out, at = [], 0
        for m in self.special.finditer(text):
            out += [self._plain(text[at : m.start()]), self.automaton.special[m.group()].to_bytes(4, "little")]
            at = m.end()
        return b"".join([*out, self._plain(text[at:])])

    def decode(self, ids: bytes) -> str:
        return b"".join(map(self.labels.__getitem__, memoryview(ids).cast("I"))).decode("utf-8", errors="replace")


_CODECS: dict[str, Codec] = {}


def codec(path: str) -> Codec:
    if path not in _CODECS:
        _CODECS[path] = Codec(path)
    return _CODECS[path]


def encode_texts(docs: DataFrame, tokenizer_path: str, keep_ids: bool = False, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Digests of the ids and of the decoded text; with ``keep_ids`` also both themselves."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        c = codec(tokenizer_path)
        for whole in batches:
            for batch in rows_of(whole):
                counts, of_ids, of_text, kept, decoded = [], [], [], [], []
                for text in batch.column(1).to_pylist():
                    ids = c.encode(text)
                    back = c.decode(ids)
                    counts.append(len(ids) // 4)
                    of_ids.append(hashlib.sha256(ids).hexdigest())
                    of_text.append(hashlib.sha256(back.encode()).hexdigest())
                    if keep_ids:
                        kept.append(memoryview(ids).cast("I").tolist())
                        decoded.append(back)
                columns = [batch.column(0), pa.array(counts, pa.int64()), pa.array(of_ids, pa.string()), pa.array(of_text, pa.string())]
                names = ["doc_id", "n_tokens", "ids_sha256", "decoded_sha256"]
                if keep_ids:
                    columns += [pa.array(kept, pa.list_(pa.int64())), pa.array(decoded, pa.string())]
                    names += ["ids", "decoded"]
                yield pa.RecordBatch.from_arrays(columns, names=names)

    return texts(docs, id_col, text_col).mapInArrow(run, SCHEMA + (", ids array<long>, decoded string" if keep_ids else ""))


def op3_bpe_codec(spark: SparkSession, sf_dir: str) -> DataFrame:
    from bagview import _tokenizer_assets

    return encode_texts(spark.read.parquet(f"{sf_dir}/documents.parquet"), _tokenizer_assets.path("byte_bpe_50k.json"))
