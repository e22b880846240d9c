import hashlib
import random
import zlib
from array import array
from collections import defaultdict

from bagview import _tokenizer_assets as P
import pyarrow as pa
import pytest

from bagview.llm import bpe_automaton, packing, token_counts
from bagview.llm.common import split_safely

HARD = [
    None, "", " ", "\n", "a  b", "a   b", "a\n b", "x \n\ny  ", "<|endoftext|> hi<|endoftext|>", "don't we'll I'VE. it's, 's. 'S,", "日本語テキスト 😀😀", "é a\x1cb \x85 c",
    "é. É, ªº. ǅ, ﬁ.", "0" * 50, "\t\t x", "Σας ΣΑΣ. it'S", "İstanbul ǅ", "İ. İ,", "x.,.", "..", ",", "\x1c.", "a<|endoftext|>b c", "mot " * 20000, "z" * 30000,
]


def texts(n=400, seed=1):
    rnd = random.Random(seed)
    return HARD + ["".join(rnd.choice("aabehtin  \n\t.,'0AéİΣ ß") for _ in range(rnd.randint(0, 60))) for _ in range(n)]


def library(name):
    from tokenizers import Tokenizer

    t = Tokenizer.from_file(P.path(name))
    t.no_padding()
    t.no_truncation()
    return t


def frame(spark):
    return spark.createDataFrame(list(enumerate(texts())), "doc_id long, text string").repartition(3)


@pytest.mark.parametrize("name", ["word_bpe_49k.json", "byte_bpe_50k.json"])
def test_counts_equal_the_library(spark, name):
    t = library(name)
    got = {r.doc_id: (r.n_bytes, r.n_tokens) for r in token_counts.count_tokens(frame(spark), P.path(name), call_bytes=2000, piece_chars=500).collect()}
    for i, x in enumerate(texts()):
        assert got[i] == (len((x or "").encode()), len(t.encode(x or "", add_special_tokens=False).ids)), x


def test_counts_by_sentencepiece(spark):
    import sentencepiece

    m = sentencepiece.SentencePieceProcessor(model_file=P.path("piece_bpe_32k.model"))
    got = {r.doc_id: r.n_tokens for r in token_counts.count_tokens(frame(spark), P.path("piece_bpe_32k.model")).collect()}
    assert all(got[i] == len(m.encode(x or "")) for i, x in enumerate(texts()))


def test_calls_are_balanced():
    sizes = [5, 900, 20, 20, 20, 400, 450, 3]
    calls = token_counts.balanced(sizes, 900)
    assert sorted(i for c in calls for i in c) == list(range(8))
    assert max(sum(sizes[i] for i in c) for c in calls) <= 1000
    assert "".join(split_safely("ab cd ef gh " * 50, 17)) == "ab cd ef gh " * 50


def test_automaton_encodes_and_decodes_as_the_library(spark):
    t = library("byte_bpe_50k.json")
    got = {r.doc_id: r for r in bpe_automaton.encode_texts(frame(spark), P.path("byte_bpe_50k.json"), keep_ids=True).collect()}
    for i, x in enumerate(texts()):
        ids = t.encode(x or "", add_special_tokens=False).ids
        assert got[i].ids == ids, x
        assert got[i].decoded == t.decode(ids, skip_special_tokens=False)
        assert got[i].ids_sha256 == hashlib.sha256(array("I", ids).tobytes()).hexdigest()


def test_arcs_are_exactly_the_pairs_that_stay_apart():
    letters = {c: i for i, c in enumerate("abc")}
    merges = [("a", "b"), ("c", "c"), ("ab", "ab"), ("a", "a"), ("cc", "ab"), ("b", "b"), ("aa", "aa")]
    vocab = dict(letters)
    for u, v in merges:
        vocab[u + v] = len(vocab)
    auto = bpe_automaton.Automaton(vocab, merges)

    def bpe(s):
        parts = list(s)
        for u, v in merges:
            i = 0
            while i < len(parts) - 1:
                if (parts[i], parts[i + 1]) == (u, v):
                    parts[i : i + 2] = [u + v]
                i += 1
        return parts

    for p in vocab:
        for q in vocab:
            assert auto.follows(vocab[p], vocab[q]) == (bpe(p + q) == [p, q]), (p, q)
    rnd = random.Random(0)
    for _ in range(500):
        w = "".join(rnd.choice("abc") for _ in range(rnd.randint(1, 14)))
        assert auto.spell(w.encode()) == [vocab[x] for x in bpe(w)], w


def test_packing_is_whole_gapless_and_tight(spark):
    t = library("word_bpe_49k.json")
    rows = packing.pack_documents(frame(spark), P.path("word_bpe_49k.json"), capacity=256).collect()
    pieces, sequences = defaultdict(list), defaultdict(list)
    for r in rows:
        pieces[r.doc_id].append(r)
        sequences[r.sequence_id].append((r.offset, r.length))
    for i, x in enumerate(texts()):
        ids = [*t.encode(x or "", add_special_tokens=False).ids, 2]
        at = 0
        for r in sorted(pieces[i], key=lambda r: r.start):
            assert r.start == at and r.doc_tokens == len(ids)
            assert r.ids_crc32 == zlib.crc32(array("I", ids[at : at + r.length]).tobytes())
            at += r.length
        assert at == len(ids)
    for held in sequences.values():
        at = 0
        for offset, length in sorted(held):
            assert offset == at
            at += length
        assert at <= 256
    total = sum(r.length for r in rows)
    assert len(sequences) <= total / 256 * 1.12 + 1
    assert sorted(sequences) == list(range(len(sequences)))


def test_patterns_hold_every_length():
    rnd = random.Random(4)
    histogram = {rnd.randint(1, 512): rnd.randint(1, 50) for _ in range(100)}
    patterns = packing.plan_patterns(histogram, 512)
    held = defaultdict(int)
    for times, lengths in patterns:
        assert sum(lengths) <= 512 and list(lengths) == sorted(lengths, reverse=True)
        for n in lengths:
            held[n] += times
    assert dict(held) == histogram
    assert packing.plan_patterns({}, 512) == []


def test_empty_tables(spark):
    none = spark.createDataFrame([], "doc_id long, text string, length int, rank int")
    assert token_counts.count_tokens(none, P.path("word_bpe_49k.json")).collect() == []
    assert packing.pack_documents(none, P.path("word_bpe_49k.json")).collect() == []
    assert bpe_automaton.encode_texts(none, P.path("byte_bpe_50k.json")).collect() == []


def test_words_are_read_byte_by_byte_from_a_table_of_any_size():
    path = P.path("byte_bpe_50k.json")
    from tokenizers import Tokenizer

    library, rnd = Tokenizer.from_file(path), random.Random(3)
    automaton = bpe_automaton.Codec(path).automaton
    words = ["".join(rnd.choice(a) for _ in range(rnd.randint(1, 40))) for a in ("abc", "theinga", "01", "éñ中🙂") for _ in range(150)]
    words += ["a" * 20_000, "ab" * 10_000, "".join(rnd.choice("abcdefghij") for _ in range(20_000))]
    want = [library.encode(w, add_special_tokens=False).ids for w in words]
    for most in (200_000, 3):
        automaton.most_states = most
        automaton._clear()
        assert [automaton.spell(w.encode()) for w in words] == want
    automaton.most_states = 200_000
    automaton._clear()
    for w in words:
        automaton.spell(w.encode())
    size = len(automaton.next)
    for w in words:
        automaton.spell(w.encode())
    assert len(automaton.next) == size  # read from the table alone
    for p, byte in [(k >> 8, k & 255) for k in list(automaton.next)[:2000]]:
        at = automaton.states[p]
        ends = [automaton.token[n] for q, n in ((at[i], automaton.child.get(at[i + 1] << 8 | byte)) for i in range(0, len(at), 2)) if n is not None and automaton.token[n] >= 0 and (q < 0 or automaton.follows(q, automaton.token[n]))]
        assert len(ends) == 1  # deterministic: exactly one arc ends after each byte


def test_words_and_marks_of_packed_texts_are_learnt_apart():
    words = packing.WordIds(P.path("word_bpe_49k.json"))
    t = library("word_bpe_49k.json")
    batch = [f"{a}{b}{m}" for m in ("%%%", "!!", "...", " $$$", "'", "7") for a in "abcdefgh" for b in ("er", "ÉS", "ing")]
    for _ in range(2):
        assert [array("I", x).tolist() for x in words.encode(batch)] == [t.encode(x, add_special_tokens=False).ids for x in batch]
    assert len(words.known) <= 24 + 6 + 1  # not one entry for each word with each mark after it


def test_words_cut_by_column_keep_the_ids_of_the_library():
    rnd = random.Random(5)
    signs = [*"abstremvld  \n\t\r\x0b\x0c.,''\"!-$%(0123ATSÉéß×÷ªº²\x85\xa0\x1c\x00<|>", "́", "̸", "̊", "İ", "ſ", "Σ", "’", "…", "日", "한", "ᄀ", "ﬁ", "😀", "　", "Ж", "٣", "'s", "'RE", "'t", "<|endoftext|>", "<|ENDOFTEXT|>", " "]
    batch = ["".join(rnd.choice(signs[: rnd.choice([30, 60, len(signs)])]) for _ in range(rnd.choice([0, 1, 3, 30]))) for _ in range(4000)] + [x or "" for x in HARD]
    want = library("word_bpe_49k.json").encode_batch(batch, add_special_tokens=False)
    words = packing.WordIds(P.path("word_bpe_49k.json"), most_words=50)
    column = pa.array(["x y", *batch]).slice(1)
    for got in (words.encode(batch), words.encode(column), [x for i in range(0, len(batch), 7) for x in words.encode(column.slice(i, 7))]):
        assert [array("I", x).tolist() for x in got] == [e.ids for e in want]
    assert words.encode([]) == [] and words.encode(["", " \n"]) == [b"", b""]
    held, edges = packing.cut_words(pa.array(["Don't x.,5É", "", " A<|b|> c"]))
    assert held.to_pylist() == [b"don", b"'t", b"x", b".,", b"5", "é".encode(), b"A<|b|>", b"c"] and edges.tolist() == [0, 6, 6, 8]


def test_a_tokenizer_with_other_steps_is_cut_at_blanks_only(tmp_path):
    from tokenizers import pre_tokenizers

    t = library("word_bpe_49k.json")
    t.pre_tokenizer = pre_tokenizers.Sequence([pre_tokenizers.WhitespaceSplit(), pre_tokenizers.ByteLevel(add_prefix_space=False, use_regex=False)])
    t.save(f"{tmp_path}/other.json")
    batch = ["the end, of it.", "A.B c,d 12", "it's\tso"]
    assert [array("I", x).tolist() for x in packing.WordIds(f"{tmp_path}/other.json").encode(batch)] == [t.encode(x, add_special_tokens=False).ids for x in batch]
