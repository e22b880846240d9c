"""Language-model scoring: a gated recurrent network with a class-factored output softmax.

What is gathered from the corpus: the count of every word over all training documents (distributed;
stays a table), and the weights. The words whose counts reach a power of two that at most
``head_words`` words reach are the head; they go to the workers, all others are joined. The commonest
of the head are symbols of the network of their own. The rest of the head is cut into bands by powers of two of the
count, one symbol each, and all words outside the head, the unknown one included, are the last band: the network predicts the
band, and in it a word has its share of the band's mass. So scores are probabilities over all known words and one unknown.

Texts are cut into words twice, by column: to count, and to write the table of symbols that training and scoring read.

Training: every training document is trained on once, whole, in one of ``rounds`` rounds (by a hash of its text). Each
task runs truncated backpropagation through time in numpy on its own documents from common weights, the state
carried from window to window from the start of the document, the moments of its updates kept until its last document; the
weights are then averaged by tokens, level by level, so no task or driver holds more than ``FAN_IN`` sets of
weights. Documents are gathered in groups by their tokens, so the size of Arrow batches changes nothing; how documents lie in
partitions does. The start is the unigram model exactly.

Scoring: whole documents, in windows with the state carried across, lanes sorted by length.

Defined cases: a null text is empty (one token, the end); a null id is a training document with empty id text;
repeated rows are scored each; a corpus without training documents scores with all words unknown; an empty table
gives an empty table; other columns are not read.
"""

from __future__ import annotations

import heapq
import zlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import pyarrow.compute as pc
from pyspark import TaskContext
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm.common import durable, rows_of, texts

END = b""  # words are never empty, so this stands for the end of a document
FAN_IN = 16
GROUP_TOKENS, TASK_TOKENS = 2_000_000, 1_000_000
LN10 = float(np.log(10.0))


def words_of(texts: pa.Array) -> tuple[pa.Array, np.ndarray]:
    """All words (binary) of ``texts``, A-Z in lower case, parted at the six ASCII white-space characters, the end after each text; and their number by text."""
    plain = pa.Array.from_buffers(pa.string(), len(texts), texts.buffers(), offset=texts.offset)  # the kernels look at bytes only
    parts = pc.ascii_split_whitespace(pc.ascii_lower(pc.binary_join_element_wise(plain, " ", "")))  # the last part, after the blank, is empty: the end
    words, edge = parts.values, parts.offsets.to_numpy()
    lead = pc.binary_length(words.take(pa.array(edge[:-1]))).to_numpy() == 0  # white space in front: an empty part before it
    if lead.any():
        kept = np.ones(len(words), bool)
        kept[edge[:-1][lead]] = False
        words = words.filter(pa.array(kept))
    return pa.Array.from_buffers(pa.binary(), len(words), words.buffers(), offset=words.offset), np.diff(edge) - lead


def _parts(batches: Iterator[pa.RecordBatch], most_bytes: int = 8 << 20) -> Iterator[pa.RecordBatch]:
    """The same rows in batches of about ``most_bytes``."""
    held: list[pa.RecordBatch] = []
    for batch in batches:
        if batch.num_rows:
            held.append(batch)
        if sum(x.nbytes for x in held) >= most_bytes:
            yield from rows_of(_joined(held), most_bytes)
            held = []
    if held:
        yield from rows_of(_joined(held), most_bytes)


def _joined(batches: list[pa.RecordBatch]) -> pa.RecordBatch:
    return batches[0] if len(batches) == 1 else pa.concat_batches(batches)


@dataclass
class Shape:
    hidden: int = 16
    side: int = 48  # classes of words, and words in each
    window: int = 32
    lanes: int = 256


class Network:
    """GRU whose inputs are columns of a gate table, with P(class | h) P(word | class, h) on top.

    Symbols below ``side`` squared are words, ``side`` to a class; each symbol after them is a band of rarer words and a
    class of its own. Arrays hold features by lanes, so that every operation runs along many lanes.
    """

    NAMES = ("gates", "recur", "class_w", "class_b", "word_w", "word_b")

    def __init__(self, shape: Shape, weights: dict[str, np.ndarray]) -> None:
        self.shape, self.w = shape, weights
        self.moments: dict[str, tuple[np.ndarray, np.ndarray]] = {}
        self.updates = 0

    @classmethod
    def start(cls, shape: Shape, mass: np.ndarray, seed: int = 11) -> Network:
        """Weights that give the unigram model of ``mass``: the words, then the bands."""
        rnd, (h, c) = np.random.default_rng(seed), (shape.hidden, shape.side)
        by_class, bands = mass[: c * c].reshape(c, c), mass[c * c :]
        with np.errstate(divide="ignore"):
            log = lambda x: np.maximum(np.log(x), -30.0)
            class_b = log(np.concatenate([by_class.sum(1), bands]) / mass.sum())
            word_b = log(by_class / np.maximum(by_class.sum(1, keepdims=True), 1e-300))
        normal = lambda *s: rnd.normal(0, 1, s)
        w = {"gates": normal(3 * h, len(mass)) * 0.1, "recur": normal(3 * h, h) / np.sqrt(h), "class_w": normal(c + len(bands), h) * 0.01, "class_b": class_b[:, None], "word_w": normal(c, c, h) * 0.01, "word_b": word_b[:, :, None]}
        w["gates"][:h] += 1.0  # keep the state at first
        return cls(shape, {k: v.astype(np.float32) for k, v in w.items()})

    def classes_of(self, symbols: np.ndarray) -> np.ndarray:
        c = self.shape.side
        return np.where(symbols < c * c, symbols // c, symbols - (c * c - c)).astype(np.int16)

    def step(self, x: np.ndarray, state: np.ndarray, keep: np.ndarray | None = None) -> np.ndarray:
        """The next state; ``x``, the gates' columns of the input, becomes the gates. ``keep`` takes what the candidate got from the state."""
        h = self.shape.hidden
        u = self.w["recur"] @ state
        if keep is not None:
            keep[...] = u[2 * h :]
        zr, n = x[: 2 * h], x[2 * h :]
        zr += u[: 2 * h]
        zr *= np.float32(0.5)
        np.tanh(zr, out=zr)
        zr += 1
        zr *= np.float32(0.5)
        u = u[2 * h :]
        u *= zr[h:]
        n += u
        np.tanh(n, out=n)
        out = state - n
        out *= zr[:h]
        out += n
        return out

    def log_probs(self, states: np.ndarray, targets: np.ndarray) -> np.ndarray:
        """Natural log probability of each target from its state, a column of ``states``."""
        c, out = self.shape.side, np.empty(len(targets), np.float64)
        every = self.classes_of(targets)
        for i in range(0, len(targets), 8_192):
            k = every[i : i + 8_192]
            order = np.argsort(k, kind="stable")
            part, t, k = np.take(states, order + i, axis=1), targets[order + i], k[order]
            got = _log_softmax_at(self.w["class_w"] @ part + self.w["class_b"], k)
            edge = np.searchsorted(k, np.arange(c + 1))
            for j in np.flatnonzero(np.diff(edge)):
                s = slice(edge[j], edge[j + 1])
                got[s] += _log_softmax_at(self.w["word_w"][j] @ part[:, s] + self.w["word_b"][j], t[s] - j * c)
            out[i + order] = got
        return out

    def score(self, docs: list[np.ndarray], end: int) -> np.ndarray:
        """Log probability of each whole document (ids end with ``end``); state carried across windows."""
        out = np.empty(len(docs))
        order = np.argsort([-len(d) for d in docs], kind="stable")
        for i in range(0, len(docs), 4 * self.shape.lanes):
            part = order[i : i + 4 * self.shape.lanes]
            out[part] = self._score([docs[j] for j in part], end)
        return out

    def _score(self, docs: list[np.ndarray], end: int) -> np.ndarray:
        """The longest first."""
        size, h = self.shape.window, self.shape.hidden
        lengths = np.array([len(d) for d in docs])
        flat, begin = np.concatenate(docs).astype(np.int32), np.cumsum(lengths) - lengths
        total, state = np.zeros(len(docs)), np.zeros((h, len(docs)), np.float32)
        previous = np.full(len(docs), end, np.int32)
        for at in range(0, int(lengths[0]), size):
            held, targets, lanes = [], [], []
            for t in range(at, min(at + size, int(lengths[0]))):
                n = int(np.searchsorted(-lengths, -t))  # documents longer than t
                state = self.step(np.take(self.w["gates"], previous[:n], axis=1), state[:, :n])
                previous = flat[begin[:n] + t]
                held.append(state)
                targets.append(previous)
                lanes.append(np.arange(n))
            got = self.log_probs(np.concatenate(held, axis=1), np.concatenate(targets))
            total += np.bincount(np.concatenate(lanes), got, minlength=len(docs))
        return total

    def train(self, docs: list[np.ndarray], end: int, rate: float = 0.01) -> int:
        """Truncated backpropagation over whole documents, dealt to lanes of about equal length; number of tokens seen.

        The state is carried from window to window and starts anew with each document. Moments of the updates stay with the network, from call to call.
        """
        if not docs:
            return 0
        seen, size = 0, self.shape.window
        rows = _dealt(docs, self.shape.lanes)
        flat = np.concatenate([docs[i] for row in rows for i in row]).astype(np.int32)
        starts = np.zeros(len(flat), bool)
        starts[np.cumsum([0, *(len(docs[i]) for row in rows for i in row)])[:-1]] = True
        lengths = np.array([sum(len(docs[i]) for i in row) for row in rows])
        begin, longest = np.cumsum(lengths) - lengths, int(lengths[0])
        state, previous = np.zeros((self.shape.hidden, len(rows)), np.float32), np.full(len(rows), end, np.int32)
        grads: dict[str, np.ndarray] = {}
        held = 0
        for at in range(0, longest, size):
            n = int(np.searchsorted(-lengths, -at))  # lanes longer than this
            place = np.arange(at, min(at + size, longest))[:, None]
            valid = place < lengths[:n]
            index = np.where(valid, begin[:n] + place, 0)
            block = flat[index]
            made, state = self._window(block, valid, starts[index] & valid, previous[:n], state[:, :n], end)
            previous = block[-1]
            held += int(valid.sum())
            if grads:
                for k, g in made.items():
                    grads[k] += g
            else:
                grads = made
            if held >= self.shape.lanes * size // 4 or at + size >= longest:  # few lanes: several windows make an update
                self._update(grads, held, rate)
                seen, held, grads = seen + held, 0, {}
        return seen

    def _update(self, grads: dict[str, np.ndarray], count: int, rate: float) -> None:
        self.updates += 1
        for k, g in grads.items():
            m, v = self.moments.setdefault(k, (np.zeros_like(g), np.zeros_like(g)))
            g *= 0.1 / count
            m *= 0.9
            m += g
            g *= g
            v *= 0.99
            v += g  # a tenth of a gradient, squared: a hundredth of its square
            np.multiply(v, 1 / (1 - 0.99**self.updates), out=g)
            np.sqrt(g, out=g)
            g += 1e-6
            np.divide(m, g, out=g)
            g *= rate / (1 - 0.9**self.updates)
            self.w[k] -= g

    def _window(self, block: np.ndarray, valid: np.ndarray, fresh: np.ndarray, previous: np.ndarray, state: np.ndarray, end: int) -> tuple[dict, np.ndarray]:
        """Summed gradients over one window (steps, lanes), nothing beyond it; and the state after it. A text starts after ``end`` where ``fresh``."""
        h, w = self.shape.hidden, self.w
        steps, n = block.shape
        inputs = np.concatenate([previous[None, :], block[:-1]])
        inputs[fresh] = end
        inputs = inputs.ravel()
        anew = [np.flatnonzero(x) for x in fresh]
        gates = np.take(w["gates"], inputs, axis=1).reshape(3 * h, steps, n)
        before, states, from_state = (np.empty((h, steps, n), np.float32) for _ in range(3))
        for t in range(steps):
            if len(anew[t]):
                state = state.copy()
                state[:, anew[t]] = 0
            before[:, t] = state
            state = self.step(gates[:, t], state, from_state[:, t])
            states[:, t] = state
        counted = np.flatnonzero(valid)
        d_flat, grads = self._output_gradients(states.reshape(h, -1), counted, block.ravel()[counted])
        d_states = d_flat.reshape(h, steps, n)
        z, r, cand = gates[:h], gates[h : 2 * h], gates[2 * h :]
        # what a unit of the state's gradient gives: to the update gate, the reset gate, the candidate
        unit = np.empty((3 * h, steps, n), np.float32)
        to_z, to_r, to_n = unit[:h], unit[h : 2 * h], unit[2 * h :]
        keep = 1 - z
        np.subtract(before, cand, out=to_z)
        to_z *= z
        to_z *= keep
        np.multiply(cand, cand, out=to_n)
        np.subtract(1, to_n, out=to_n)
        to_n *= keep
        from_state *= r
        np.subtract(1, r, out=keep)
        from_state *= keep
        np.multiply(to_n, from_state, out=to_r)
        carry, back = np.zeros((h, n), np.float32), np.ascontiguousarray(w["recur"].T)
        by_gate = unit.reshape(3, h, steps, n)
        last, gated = np.empty((3 * h, n), np.float32), np.empty((3 * h, steps, n), np.float32)
        for t in range(steps - 1, -1, -1):
            d = d_states[:, t]
            d += carry
            by_gate[:, :, t] *= d
            last[...] = unit[:, t]
            last[2 * h :] *= r[:, t]
            gated[:, t] = last
            carry = back @ last
            d *= z[:, t]
            carry += d
            if len(anew[t]):
                carry[:, anew[t]] = 0
        grads["recur"] = gated.reshape(3 * h, -1) @ before.reshape(h, -1).T
        ids = inputs.astype(np.int16 if w["gates"].shape[1] < 32_768 else np.int32)
        order = np.argsort(ids, kind="stable")
        ids = ids[order]
        first = np.flatnonzero(np.concatenate([[True], ids[1:] != ids[:-1]]))
        table = np.zeros_like(w["gates"])
        table[:, ids[first]] = np.add.reduceat(np.take(unit.reshape(3 * h, -1), order, axis=1), first, axis=1)
        return {**grads, "gates": table}, state

    def _output_gradients(self, states: np.ndarray, counted: np.ndarray, targets: np.ndarray) -> tuple[np.ndarray, dict]:
        """Gradient of every column of ``states`` (zero where nothing is predicted), and of the output weights."""
        c, w = self.shape.side, self.w
        k = self.classes_of(targets)
        order = np.argsort(k, kind="stable")
        place, k, word = counted[order], k[order], targets[order] % c
        x = np.take(states, place, axis=1)
        p = _softmax(w["class_w"] @ x + w["class_b"])
        p[k, np.arange(len(k))] -= 1
        grads = {"class_w": p @ x.T, "class_b": p.sum(1, keepdims=True), "word_w": np.zeros_like(w["word_w"]), "word_b": np.zeros_like(w["word_b"])}
        d = np.ascontiguousarray(w["class_w"].T) @ p
        edge = np.searchsorted(k, np.arange(c + 1))
        for j in np.flatnonzero(np.diff(edge)):
            s = slice(edge[j], edge[j + 1])
            q = _softmax(w["word_w"][j] @ x[:, s] + w["word_b"][j])
            q[word[s], np.arange(q.shape[1])] -= 1
            grads["word_w"][j], grads["word_b"][j] = q @ x[:, s].T, q.sum(1, keepdims=True)
            d[:, s] += w["word_w"][j].T @ q
        out = np.zeros_like(states)
        out[:, place] = d
        return out, grads

    def pack(self) -> bytes:
        return b"".join(np.ascontiguousarray(self.w[k], np.float32).tobytes() for k in self.NAMES)

    @classmethod
    def unpack(cls, shape: Shape, data: np.ndarray, bands: int) -> Network:
        h, c, at, w = shape.hidden, shape.side, 0, {}
        for k, s in zip(cls.NAMES, ((3 * h, c * c + bands), (3 * h, h), (c + bands, h), (c + bands, 1), (c, c, h), (c, c, 1)), strict=True):
            n = int(np.prod(s))
            w[k] = data[at : at + n].reshape(s).astype(np.float32)
            at += n
        return cls(shape, w)


def _dealt(stretches: list[np.ndarray], lanes: int) -> list[list[int]]:
    """Every stretch once, in at most ``lanes`` rows of about equal length, the longest row first."""
    rows: list[list[int]] = [[] for _ in range(min(lanes, len(stretches)))]
    held = [(0, i) for i in range(len(rows))]
    for i in np.argsort([-len(x) for x in stretches], kind="stable").tolist():
        length, row = heapq.heappop(held)
        rows[row].append(i)
        heapq.heappush(held, (length + len(stretches[i]), row))
    rnd = np.random.default_rng(len(stretches))
    for row in rows:
        rnd.shuffle(row)
    return [rows[i] for _, i in sorted(held, key=lambda x: (-x[0], x[1]))]


def _softmax(x: np.ndarray) -> np.ndarray:
    """Of every column, in place. States are within 1 and biases at most 0, so logits stay small; 80 guards float32."""
    np.exp(np.minimum(x, np.float32(80), out=x), out=x)
    x *= 1 / x.sum(0)
    return x


def _log_softmax_at(x: np.ndarray, at: np.ndarray) -> np.ndarray:
    np.minimum(x, np.float32(80), out=x)
    got = x[at, np.arange(len(at))]
    return got - np.log(np.exp(x, out=x).sum(0))


def word_counts(train: DataFrame) -> DataFrame:
    """word (binary, the end included) and its count n over all rows of ``train`` (doc_id, text)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for part in _parts(batches):
            found = words_of(part.column(0))[0].value_counts()
            yield pa.RecordBatch.from_arrays([found.field("values"), found.field("counts")], names=["word", "n"])

    return train.select(F.col("text").cast("binary").alias("text")).mapInArrow(run, "word binary, n long").groupBy("word").agg(F.sum("n").alias("n"))


class Lexicon:
    """What workers know of the counts: the head, commonest words first, and the band of each word that is no symbol of its own."""

    def __init__(self, words: list[bytes], counts: np.ndarray, n: int, v: int, own: int) -> None:
        self.words, self.counts, self.n, self.v, self.own = words, counts, n, v, own
        level = np.floor(np.log2(np.maximum(counts[own:], 1))).astype(np.int64)
        band = level[0] - level if len(level) else level
        self.symbols = np.concatenate([np.arange(min(own, len(words))), own + band])
        bands = int(band[-1]) + 2 if len(band) else 1
        self.mass = np.zeros(own + bands)
        np.add.at(self.mass, self.symbols, counts + 0.1)
        self.mass[-1] += n - counts.sum() + 0.1 * (v - len(words) + 1)
        self.index: dict[bytes, int] = {}

    @property
    def bands(self) -> int:
        return len(self.mass) - self.own

    @property
    def outside(self) -> int:
        """The symbol of words that are not in the head."""
        return len(self.mass) - 1

    def lookup(self) -> dict[bytes, int]:
        if not self.index:
            self.index = {w: i for i, w in enumerate(self.words)}
        return self.index

    @property
    def end(self) -> int:
        """The symbol of the end, which is also what stands before a document."""
        at = self.lookup().get(END)
        return self.outside if at is None else int(self.symbols[at])

    def ids(self, words: list[bytes]) -> np.ndarray:
        """Place of each word and of the end in the head, -1 where it is not there."""
        return self.places(pa.array([*words, END], pa.binary()))

    def places(self, words: pa.Array) -> np.ndarray:
        """The same of a column that holds the ends."""
        return pc.fill_null(pc.index_in(words, value_set=pa.array(self.words, pa.binary())), -1).to_numpy()

    def symbols_of(self, ids: np.ndarray) -> np.ndarray:
        return np.append(self.symbols, self.outside)[ids]


def lexicon(counts: DataFrame, shape: Shape, head_words: int) -> Lexicon:
    power = F.floor(F.log2("n")).cast("int")
    levels = {r["p"]: (r["k"], r["s"]) for r in counts.groupBy(power.alias("p")).agg(F.count("*").alias("k"), F.sum("n").alias("s")).collect()}  # at most 63 rows
    n, v = sum(s for _, s in levels.values()), sum(k for k, _ in levels.values())
    least, held = 64, 0
    for p in sorted(levels, reverse=True):
        if held + levels[p][0] > head_words:
            break
        least, held = p, held + levels[p][0]
    head = counts.where(power >= least).toPandas() if held else None  # at most `head_words` rows
    pairs = sorted(zip((bytes(w) for w in head["word"]), head["n"], strict=True), key=lambda x: (-x[1], x[0])) if held else []
    return Lexicon([w for w, _ in pairs], np.array([c for _, c in pairs], np.int64), int(n), int(v), shape.side**2)


CODED = "row_id long, doc_id long, held_out boolean, round int, n_tokens long, n_outside long, head_known long, head_log double, band_log double, symbols binary, words array<binary>, times array<long>"


def _edges(lengths: np.ndarray) -> pa.Buffer:
    return pa.py_buffer(np.concatenate([[0], np.cumsum(lengths)]).astype(np.int32))


def _times_by_row(words: pa.Array, row: np.ndarray, rows: int) -> tuple[np.ndarray, pa.Array, pa.Array]:
    """By row the number of ``words``, the different ones, and how often each is there."""
    coded = words.dictionary_encode()
    pair, times = np.unique(row * max(len(coded.dictionary), 1) + coded.indices.to_numpy().astype(np.int64), return_counts=True)
    row_of, code = np.divmod(pair, max(len(coded.dictionary), 1))
    lists = lambda x: pa.Array.from_buffers(pa.list_(x.type), rows, [None, _edges(np.bincount(row_of, minlength=rows))], children=[x])
    return np.bincount(row, minlength=rows), lists(coded.dictionary.take(pa.array(code))), lists(pa.array(times.astype(np.int64)))


def code_documents(docs: DataFrame, lex: Lexicon, rounds: int) -> DataFrame:
    """Per row its symbols, what the head gives, and the words outside the head with their numbers."""
    known = docs.sparkSession.sparkContext.broadcast(lex)
    kind = _kind(lex)

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        lexicon_ = known.value
        log_c = np.log10(lexicon_.counts + 0.1)
        with np.errstate(divide="ignore"):
            log_mass = np.log10(lexicon_.mass)
        own = np.arange(len(lexicon_.words)) < lexicon_.own
        in_band = np.where(own, 0.0, log_c - log_mass[lexicon_.symbols])
        log_c, in_band, symbols = np.append(log_c, 0.0), np.append(in_band, 0.0), np.append(lexicon_.symbols, lexicon_.outside).astype(kind)
        row = TaskContext.get().partitionId() << 40
        for part in _parts(batches):
            words, n_tokens = words_of(part.column(2))
            ids, first, rows = lexicon_.places(words), np.cumsum(n_tokens) - n_tokens, len(n_tokens)
            away = np.flatnonzero(ids < 0)
            n_outside, rare, times = _times_by_row(words.take(pa.array(away)), np.searchsorted(first, away, side="right") - 1, rows)
            coded = pa.Array.from_buffers(pa.binary(), rows, [None, _edges(n_tokens * kind.itemsize), pa.py_buffer(symbols[ids])])
            columns = (
                np.arange(row, row + rows), part.column(0), part.column(1), np.array([zlib.crc32(text.as_buffer()) % rounds for text in part.column(2)], np.int32), n_tokens.astype(np.int64), n_outside,
                n_tokens - n_outside, np.add.reduceat(log_c[ids], first), np.add.reduceat(in_band[ids], first), coded, rare, times,
            )
            row += rows
            yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in columns], names=[x.split()[0] for x in CODED.split(", ")])

    return docs.select("doc_id", "held_out", F.col("text").cast("binary").alias("text")).mapInArrow(run, CODED)


def _kind(lex: Lexicon) -> np.dtype:
    return np.dtype("<i2" if len(lex.mass) < 32_768 else "<i4")


def _groups(batches: Iterator[pa.RecordBatch], kind: np.dtype, most: int) -> Iterator[list[np.ndarray]]:
    """The documents of a task in order, in groups of about ``most`` tokens, however they come in batches."""
    group, held = [], 0
    for batch in batches:
        for value in batch.column(0):
            group.append(np.frombuffer(value.as_buffer(), kind))
            held += len(group[-1])
            if held >= most:
                yield group
                group, held = [], 0
    if group:
        yield group


def train(coded: DataFrame, lex: Lexicon, shape: Shape, rounds: int) -> Network:
    """Weights after every training row of ``coded`` was trained on once."""
    spark = coded.sparkSession
    network = Network.start(shape, lex.mass)
    if not lex.n:
        return network
    kind, bands, end = _kind(lex), lex.bands, lex.end
    tasks = -(-lex.n // TASK_TOKENS)
    for part in range(rounds):
        start, rate = spark.sparkContext.broadcast(network.pack()), 0.01 / (1 + part)

        def run(batches: Iterator[pa.RecordBatch], start=start, rate=rate) -> Iterator[pa.RecordBatch]:
            own = Network.unpack(shape, np.frombuffer(start.value, np.float32), bands)
            tokens = sum(own.train(group, end, rate) for group in _groups(batches, kind, GROUP_TOKENS))
            if tokens:
                data = np.frombuffer(own.pack(), np.float32) * np.float32(tokens)
                yield pa.RecordBatch.from_arrays([pa.array([tokens], pa.int64()), pa.array([data.tobytes()], pa.binary())], names=["tokens", "data"])

        def add(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
            tokens, total = 0, None
            for batch in batches:
                for n, data in zip(batch.column(0).to_pylist(), batch.column(1), strict=True):
                    x = np.frombuffer(data.as_buffer(), np.float32).astype(np.float64)
                    tokens, total = tokens + n, x if total is None else total + x
            if tokens:
                yield pa.RecordBatch.from_arrays([pa.array([tokens], pa.int64()), pa.array([total.astype(np.float32).tobytes()], pa.binary())], names=["tokens", "data"])

        source = coded.where(~F.col("held_out") & (F.col("round") == part)).select("symbols").coalesce(tasks)  # a task with few tokens would hardly learn
        made = source.mapInArrow(run, "tokens long, data binary")
        left = source.rdd.getNumPartitions()
        while left > FAN_IN:
            left = -(-left // FAN_IN)
            made = made.repartition(left).mapInArrow(add, "tokens long, data binary")
        got = [(r["tokens"], np.frombuffer(bytes(r["data"]), np.float32)) for r in made.collect()]  # at most FAN_IN rows
        if got:
            network = Network.unpack(shape, (sum(x.astype(np.float64) for _, x in got) / sum(n for n, _ in got)).astype(np.float32), bands)
    return network


def network_scores(coded: DataFrame, lex: Lexicon, network: Network) -> DataFrame:
    """The rows of ``coded`` with ``network_log``, the log10 probability of their symbols, for the symbols."""
    shape, kind, bands, end = network.shape, _kind(lex), lex.bands, lex.end
    weights = coded.sparkSession.sparkContext.broadcast(network.pack())
    kept = [c for c in coded.columns if c not in ("symbols", "words", "times", "round")]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        own = Network.unpack(shape, np.frombuffer(weights.value, np.float32), bands)
        for batch in batches:
            got = own.score([np.frombuffer(x.as_buffer(), kind) for x in batch.column(len(kept))], end) / LN10
            yield pa.RecordBatch.from_arrays([*batch.columns[:-1], pa.array(got, pa.float64())], names=[*kept, "network_log"])

    schema = ", ".join(x for x in CODED.split(", ") if x.split()[0] in kept)
    return coded.select(*kept, "symbols").mapInArrow(run, f"{schema}, network_log double")


def score_documents(docs: DataFrame, shape: Shape | None = None, head_words: int = 200_000, rounds: int = 2) -> DataFrame:
    """Counts, unigram base and network score of every row; learns from rows whose crc32(id) mod 10 is not 0."""
    shape = shape or Shape()
    rows = texts(docs).withColumn("held_out", F.coalesce(F.crc32(F.col("doc_id").cast("string").cast("binary")) % 10 == 0, F.lit(False)))
    counts = durable(word_counts(rows.where(~F.col("held_out"))), "words")
    lex = lexicon(counts, shape, head_words)
    coded = durable(code_documents(rows, lex, rounds), "coded")
    scored = network_scores(coded, lex, train(coded, lex, shape, rounds))
    outside = coded.select("row_id", F.explode(F.arrays_zip("words", "times")).alias("x")).select("row_id", F.col("x.words").alias("word"), F.col("x.times").alias("times"))
    log_c = F.log10(F.coalesce("n", F.lit(0)) + 0.1)
    # outside the head no word is common, so this join has no hot key
    tails = outside.join(counts, "word", "left").groupBy("row_id").agg(F.sum(F.col("times") * log_c).alias("tail_log"), F.sum(F.when(F.col("n").isNotNull(), F.col("times")).otherwise(0)).alias("tail_known"))
    tail_log, tail_known = F.coalesce("tail_log", F.lit(0.0)), F.coalesce("tail_known", F.lit(0))
    whole, beyond = float(np.log10(lex.n + 0.1 * (lex.v + 1))), float(np.log10(lex.mass[-1]))
    return scored.join(tails, "row_id", "left").select(
        "doc_id", "held_out", "n_tokens", (F.col("head_known") + tail_known).alias("n_known"), F.lit(lex.n).cast("long").alias("train_tokens"),
        (F.col("head_log") + tail_log - F.col("n_tokens") * whole).alias("base_score"),
        (F.col("network_log") + F.col("band_log") + tail_log - F.col("n_outside") * beyond).alias("score"),
    )


def op1_lm_scoring(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_documents(spark.read.parquet(f"{sf_dir}/documents.parquet"))
