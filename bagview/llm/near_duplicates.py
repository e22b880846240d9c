"""N-gram Jaccard join by an LSH forest of MinHash signatures with exact verification.

A text is the set of its shingles of five words (64-bit hashes; a text of fewer words is one shingle).
Texts with equal sets are folded first, so copies are counted and never paired. A set has a signature of ``max_depth``
minimum hashes in each of ``trees`` trees; a tree is the trie of these signatures, and texts meet where they
share a prefix. The trie's nodes of one depth are the groups of equal prefixes; nodes with the same
members, in another tree or further down, are one node.

The forest is searched from the longest prefixes up. At each depth the pairs that share a prefix there for the first time (not
at a longer one, nor in a tree before) are compared by signature and, if these agree well enough, verified on the sets. A
link of similarity s is found at depth d with probability p = 1 - (1 - s^d)^trees, so the links a text has found so far
stand for sum(1 / p) links. A text whose found links are the target share of that stops; all others, those
without links among them, have their prefixes shortened, until the depth at which even a pair at the threshold is found with the
target probability. A text that has stopped is still met by those that go on.

Scale: groups of equal prefixes, not components, are the unit of work. A group over ``BLOCK_TEXTS`` texts is cut into
blocks and handled block pair by block pair. Signatures go to the blocks first; sets follow only for texts that have a
pair to verify there. Pairs are never rows: a task returns per text the number of its links and one link to its
class inside the block.

Result: one row per input row with ``class_id`` (smallest doc_id of the class), ``n_links`` (rows whose text is as similar
as the threshold, copies included) and ``n_shingles``.

Defined cases: null, empty and blank texts have no shingles, link to nothing and are a class of their own;
repeated rows are copies of each other; a null id never names a class unless all ids of it are null; an empty
table gives an empty table; other columns are not read.
"""

from __future__ import annotations

import hashlib
from collections.abc import Iterator
from dataclasses import dataclass

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from bagview.llm.common import durable, keep_tables, rows_of, texts
from bagview.llm.components import components

BLOCK_TEXTS = 512
#: Signatures of 160 hashes agree within this of the similarity, but for one pair in 10^9.
MARGIN = 0.2
_STEP, _MIX = np.uint64(0x9E3779B97F4A7C15), np.uint64(0xD6E8FEB86659FD93)
_WORDS: dict[str, int] = {}


def depth_for(threshold: float, trees: int, max_depth: int, recall: float) -> int:
    """Longest prefix that still finds a pair at the threshold with probability ``recall``."""
    for depth in range(max_depth, 0, -1):
        if 1 - (1 - threshold**depth) ** trees >= recall:
            return depth
    raise ValueError("no prefix of these trees reaches the recall")


def shingles(text: str, n: int = 5) -> np.ndarray:
    """Sorted distinct 64-bit hashes of the runs of ``n`` words."""
    words = text.split()
    if not words:
        return np.zeros(0, np.uint64)
    known = _WORDS
    got = list(map(known.get, words))
    if None in got:
        if len(known) > 150_000:
            known.clear()
        for i, h in enumerate(got):
            if h is None:
                got[i] = known[words[i]] = xxhash.xxh64_intdigest(words[i])
    h = np.array(got, np.uint64)
    if len(h) < n:
        out = np.array([len(h)], np.uint64)
        for k in range(len(h)):
            out *= _STEP
            out += h[k : k + 1]
    else:
        out = h[: len(h) - n + 1].copy()
        for k in range(1, n):
            out *= _STEP
            out += h[k : len(h) - n + 1 + k]
    out ^= out >> np.uint64(29)
    out *= _MIX
    out ^= out >> np.uint64(32)
    return np.unique(out)


class Forest:
    """Signatures: in each tree ``depth`` minimum hashes of a set."""

    def __init__(self, trees: int, depth: int, seed: int = 5) -> None:
        rnd = np.random.default_rng(seed)
        self.trees, self.depth = trees, depth
        self.factors = rnd.integers(1, 2**31, trees * depth, dtype=np.uint32) * np.uint32(2) + np.uint32(1)
        self.shifts = rnd.integers(0, 2**32, trees * depth, dtype=np.uint32)

    def signature(self, hashes: np.ndarray) -> np.ndarray:
        low = np.full(self.trees * self.depth, np.iinfo(np.uint32).max, np.uint32)
        short = (hashes >> np.uint64(32)).astype(np.uint32)
        for i in range(0, len(short), 512):
            part = short[i : i + 512, None] * self.factors
            part += self.shifts
            np.minimum(low, part.min(axis=0), out=low)
        return low

    def prefixes(self, signatures: np.ndarray, depth: int) -> np.ndarray:
        """(texts, trees): a number for the first ``depth`` hashes of each signature."""
        x = signatures.reshape(len(signatures), self.trees, self.depth)
        out = np.zeros(x.shape[:2], np.uint64)
        for i in range(depth):
            out = (out ^ x[:, :, i]) * _STEP
            out ^= out >> np.uint64(29)
        return out

    def found(self, similarity: np.ndarray | float, depth: int) -> np.ndarray | float:
        """Probability that a pair shares a prefix of ``depth`` hashes."""
        return 1 - (1 - similarity**depth) ** self.trees


def _digest(hashes: np.ndarray) -> bytes:
    return hashlib.md5(hashes.tobytes()).digest()


def signatures(docs: DataFrame, forest: Forest, n: int) -> DataFrame:
    """doc_id, MD5 of the text, digest of the shingle set, its size, and its signature (null for an empty set)."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_tables("near_duplicates", _WORDS.clear)
        for whole in batches:
            for batch in rows_of(whole):
                digests, sizes, signed = [], [], []
                for text in batch.column(1).to_pylist():
                    s = shingles(text, n)
                    digests.append(_digest(s))
                    sizes.append(len(s))
                    signed.append(forest.signature(s).tobytes() if len(s) else None)
                yield pa.RecordBatch.from_arrays([batch.column(0), batch.column(2), pa.array(digests, pa.binary()), pa.array(sizes, pa.int64()), pa.array(signed, pa.binary())], names=["doc_id", "text_md5", "digest", "size", "signature"])

    return docs.select("doc_id", "text", F.md5("text").alias("text_md5")).mapInArrow(run, "doc_id long, text_md5 string, digest binary, size long, signature binary")


def sets_of(docs: DataFrame, n: int) -> DataFrame:
    """digest and packed shingles of the texts (text, digest); rows whose text has another digest go."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        keep_tables("near_duplicates", _WORDS.clear)
        for whole in batches:
            for batch in rows_of(whole):
                kept, packed = [], []
                for text, digest in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist(), strict=True):
                    s = shingles(text, n)
                    if _digest(s) == digest:
                        kept.append(digest)
                        packed.append(s.tobytes())
                yield pa.RecordBatch.from_arrays([pa.array(kept, pa.binary()), pa.array(packed, pa.binary())], names=["digest", "packed"])

    return docs.mapInArrow(run, "digest binary, packed binary").dropDuplicates(["digest"])


def common(left: list[np.ndarray], right: list[np.ndarray] | None = None, columns: int = 4096) -> np.ndarray:
    """Sizes of the intersections of all sets of ``left`` with all of ``right`` (else with the others of ``left``)."""
    sets = left + (right or [])
    owner = np.repeat(np.arange(len(sets)), [len(s) for s in sets])
    values, column, count = np.unique(np.concatenate(sets), return_inverse=True, return_counts=True)
    everywhere = int((count == len(sets)).sum())
    useful = (count > 1) & (count < len(sets))
    place = np.full(len(values), -1)
    place[useful] = np.arange(useful.sum())
    column = place[column]
    owner, column = owner[column >= 0], column[column >= 0]
    order = np.argsort(column, kind="stable")
    owner, column = owner[order], column[order]
    cut = len(left)
    out = np.full((cut, len(right) if right else cut), everywhere, np.float32)
    for at in range(0, int(useful.sum()), columns):
        s = slice(*np.searchsorted(column, [at, at + columns]))
        dense = np.zeros((len(sets), columns), np.float32)
        dense[owner[s], column[s] - at] = 1
        out += dense[:cut] @ (dense[cut:] if right else dense).T
    return out


@dataclass
class Search:
    """What a task on one depth needs to know."""

    forest: Forest
    levels: tuple[int, ...]  # depths, longest first
    at: int  # the place of this one
    threshold: float

    def pairs(self, tree: int, block: np.ndarray, signatures: np.ndarray, sizes: np.ndarray, active: np.ndarray, across: bool) -> tuple[np.ndarray, np.ndarray]:
        """(left, right): the pairs of texts of one block, or of two, that meet here first, can be similar, and are sought by one of them."""
        here = self.forest.prefixes(signatures, self.levels[self.at])
        left, right = np.nonzero(np.triu(here[:, None, tree] == here[None, :, tree], 1))
        if across:
            other = block[left] != block[right]
            left, right = left[other], right[other]
        a, b = sizes[left], sizes[right]
        keep = (active[left] | active[right]) & (np.minimum(a, b) >= self.threshold * np.maximum(a, b) - 1e-9)
        left, right = left[keep], right[keep]
        before = self.forest.prefixes(signatures, self.levels[self.at - 1]) if self.at else None
        out = []
        for i in range(0, len(left), 20_000):
            x, y = left[i : i + 20_000], right[i : i + 20_000]
            met = (here[x, :tree] == here[y, :tree]).any(axis=1)
            if before is not None:
                met |= (before[x] == before[y]).any(axis=1)
            x, y = x[~met], y[~met]
            alike = (signatures[x] == signatures[y]).mean(axis=1) >= self.threshold - MARGIN
            out.append((x[alike], y[alike]))
        return (np.concatenate([x for x, _ in out]), np.concatenate([y for _, y in out])) if out else (left, right)

    def verified(self, left: np.ndarray, right: np.ndarray, sets: list[np.ndarray]) -> tuple[np.ndarray, np.ndarray, np.ndarray]:
        """The pairs that reach the threshold, and their similarities."""
        if len(left) > 2 * len(sets):
            shared = common(sets)[left, right].astype(np.float64)
        else:
            shared = np.array([len(np.intersect1d(sets[i], sets[j], assume_unique=True)) for i, j in zip(left, right, strict=True)], np.float64)
        size = np.array([len(s) for s in sets], np.float64)
        either = size[left] + size[right] - shared
        good = shared >= self.threshold * either - 1e-9 * either
        return left[good], right[good], (shared / either)[good]


def _labels(n: int, left: np.ndarray, right: np.ndarray) -> np.ndarray:
    """The smallest member of each one's component."""
    label = np.arange(n)
    while True:
        low = label.copy()
        np.minimum.at(low, left, label[right])
        np.minimum.at(low, right, label[left])
        low = low[low]
        if (low == label).all():
            return label
        label = low


KEY = ("part", "first", "second")


def _grouped(batches: Iterator[pa.RecordBatch]) -> Iterator[dict[str, list]]:
    """The columns of each run of rows with equal ``KEY``."""
    at, held = None, None
    for batch in batches:
        c = {name: batch.column(i).to_pylist() for i, name in enumerate(batch.schema.names)}
        keys = list(zip(*(c[k] for k in KEY), strict=True))
        begin = 0
        for i in range(1, len(keys) + 1):
            if i < len(keys) and keys[i] == keys[begin]:
                continue
            part = {k: v[begin:i] for k, v in c.items()}
            if held is not None and keys[begin] == at:
                for k, v in part.items():
                    held[k] += v
            else:
                if held is not None:
                    yield held
                at, held = keys[begin], part
            begin = i
    if held is not None:
        yield held


def _arrays(g: dict[str, list]) -> tuple[np.ndarray, np.ndarray, np.ndarray, np.ndarray]:
    signatures_ = np.frombuffer(b"".join(g["signature"]), np.uint32).reshape(len(g["signature"]), -1)
    return np.array(g["own"]), signatures_, np.array(g["size"]), np.array(g["active"])


def sought(placed: DataFrame, search: Search) -> DataFrame:
    """The keys and digests of ``placed`` that have a pair to verify there."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kept: list[tuple] = []
        flush = lambda: pa.RecordBatch.from_arrays([pa.array([k[i] for k in kept], t) for i, t in enumerate((pa.int64(), pa.int32(), pa.int32(), pa.binary()))], names=[*KEY, "digest"])
        for g in _grouped(batches):
            if len(g["digest"]) > 1:
                pairs = search.pairs(g["tree"][0], *_arrays(g), g["first"][0] != g["second"][0])
                kept += [(g["part"][i], g["first"][i], g["second"][i], g["digest"][i]) for i in np.unique(np.concatenate(pairs)).tolist()]
            if len(kept) > 5_000:
                yield flush()
                kept = []
        if kept:
            yield flush()

    return placed.repartition(*KEY).sortWithinPartitions(*KEY).mapInArrow(run, "part long, first int, second int, digest binary")


def links_of(placed: DataFrame, search: Search) -> DataFrame:
    """node, hub, links (rows), found (texts), missed (expected, by depth) for every text with links, group by group as the sorted rows pass."""
    names = ["node", "hub", "links", "found", "missed"]
    kinds = (pa.binary(), pa.binary(), pa.int64(), pa.int64(), pa.list_(pa.float64()))

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        rows: list[tuple] = []
        flush = lambda: pa.RecordBatch.from_arrays([pa.array([r[i] for r in rows], t) for i, t in enumerate(kinds)], names=names)
        for g in _grouped(batches):
            if len(g["digest"]) < 2:
                continue
            sets = [np.frombuffer(x, np.uint64) for x in g["packed"]]
            left, right, alike = search.verified(*search.pairs(g["tree"][0], *_arrays(g), g["first"][0] != g["second"][0]), sets)
            n, copies = len(sets), np.array(g["copies"])
            both, other = np.concatenate([left, right]), np.concatenate([right, left])
            links, found = np.bincount(both, copies[other], n), np.bincount(both, minlength=n)
            missed = []
            for depth in search.levels:
                p = search.forest.found(np.concatenate([alike, alike]), depth)
                missed.append(np.bincount(both, (1 - p) / p, n))
            label = _labels(n, left, right)
            rows += [(g["digest"][i], g["digest"][label[i]], int(links[i]), int(found[i]), [float(m[i]) for m in missed]) for i in np.flatnonzero(found).tolist()]
            if len(rows) > 5_000:
                yield flush()
                rows = []
        if rows:
            yield flush()

    return placed.repartition(*KEY).sortWithinPartitions(*KEY).mapInArrow(run, "node binary, hub binary, links long, found long, missed array<double>")


def forest_links(nodes: DataFrame, rows: DataFrame, forest: Forest, threshold: float, recall: float, n: int) -> DataFrame:
    """The links of all texts of ``nodes`` (digest, rep, copies, size, signature), from the longest prefixes up."""
    floor = depth_for(threshold, forest.trees, forest.depth, recall)
    levels = (*range(forest.depth, floor, -2), floor)
    trees = F.sequence(F.lit(0), F.lit(forest.trees - 1))
    prefix = lambda t, depth: F.xxhash64(t, F.substring(F.col("signature"), t * (4 * forest.depth) + 1, F.lit(4 * depth)))
    held = nodes.select("digest", F.explode(F.transform(trees, lambda t: prefix(t, floor))).alias("label"))
    met = held.groupBy("label").agg(F.count("*").alias("k")).where("k > 1")
    company = held.join(met, "label", "left_semi").select("digest").distinct()
    near = durable(nodes.join(company, "digest"), "near")
    place = lambda i: F.transform(trees, lambda t: F.struct(F.lit(i).alias("level"), t.alias("tree"), prefix(t, levels[i]).alias("label")))
    spots = F.flatten(F.array(*[place(i) for i in range(len(levels))]))
    members = durable(near.select("digest", F.explode(spots).alias("s")).select("digest", "s.*"), "members")
    # nodes of the tries with the same members (count and two sums of hashes) are one, the deepest in the first tree
    mark = [F.count("*").alias("k"), F.bit_xor(F.xxhash64("digest")).alias("x"), F.sum(F.pmod(F.xxhash64("digest", F.lit(1)), F.lit(1 << 31))).alias("y")]
    groups = members.groupBy("level", "tree", "label").agg(*mark).where("k > 1").groupBy("k", "x", "y").agg(F.min(F.struct("level", "tree", "label")).alias("g")).select("k", "g.*")
    members = durable(members.join(groups, ["level", "tree", "label"]), "grouped")
    with_text = near.select("rep", "digest").join(rows.hint("merge"), F.col("rep").eqNullSafe(rows["doc_id"])).select("text", "digest")
    sets = durable(sets_of(with_text, n), "sets")
    links, stopped = None, None
    for i in range(len(levels)):
        search = Search(forest, levels, i, threshold)
        there = members.where(F.col("level") == i).join(near.select("digest", "copies", "size", "signature"), "digest").withColumn("part", F.xxhash64("tree", "label"))
        if stopped is None:
            there = there.withColumn("active", F.lit(True))
        else:
            there = there.join(stopped, "digest", "left").withColumn("active", F.col("stop").isNull()).drop("stop")
            there = there.join(there.where("active").select("part").distinct(), "part", "left_semi")
        blocks = F.ceil(F.col("k") / BLOCK_TEXTS).cast("int")
        there = there.withColumn("own", F.pmod(F.xxhash64("digest", F.lit(1)), blocks).cast("int")).withColumn("other", F.explode(F.sequence(F.lit(0), blocks - 1)))
        placed = there.select("part", F.least("own", "other").alias("first"), F.greatest("own", "other").alias("second"), "own", "tree", "digest", "copies", "size", "signature", "active")
        wanted = durable(sought(placed, search), "sought")
        found = links_of(placed.join(wanted, [*KEY, "digest"]).join(sets, "digest"), search)
        links = durable(found if links is None else links.unionByName(found), "links")
        so_far = links.groupBy(F.col("node").alias("digest")).agg(F.sum("found").alias("f"), F.sum(F.col("missed")[i]).alias("m"))
        stopped = so_far.where(F.col("m") <= (1 - recall) * F.col("f")).select("digest", F.lit(True).alias("stop"))
    return links


def near_duplicates(docs: DataFrame, threshold: float = 0.8, n: int = 5, trees: int = 20, max_depth: int = 8, recall: float = 0.9999, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    rows = texts(docs, id_col, text_col)
    forest = Forest(trees, max_depth)
    signed = durable(signatures(rows, forest, n), "signatures")
    nodes = durable(signed.where("size > 0").groupBy("digest").agg(F.min("doc_id").alias("rep"), F.count("*").alias("copies"), F.first("size").alias("size"), F.first("signature").alias("signature")), "nodes")
    links = forest_links(nodes, rows, forest, threshold, recall, n)
    classes = components(links.select(F.col("node").alias("a"), F.col("hub").alias("b")))
    named = nodes.select("digest", "rep", "copies").join(classes.select(F.col("node").alias("digest"), "label"), "digest", "left").join(links.groupBy(F.col("node").alias("digest")).agg(F.sum("links").alias("links")), "digest", "left")
    named = named.withColumn("label", F.coalesce("label", "digest"))
    ids = named.groupBy("label").agg(F.min("rep").alias("class_id"))
    found = named.join(ids, "label").select("digest", "class_id", F.hex("label").alias("class_key"), (F.col("copies") - 1 + F.coalesce("links", F.lit(0))).alias("n_links"))
    return signed.drop("signature").join(found, "digest", "left").select(
        "doc_id", "text_md5", "class_key", F.when(F.col("size") > 0, F.col("class_id")).otherwise(F.col("doc_id")).alias("class_id"), F.coalesce("n_links", F.lit(0)).cast("long").alias("n_links"), F.col("size").alias("n_shingles")
    )


def _free_names(taken: list[str], n: int, start: str) -> list[str]:
    """Names that no column has, whatever its case."""
    held, out, i = {c.lower() for c in taken}, [], 0
    while len(out) < n:
        if f"{start}{i}" not in held:
            out.append(f"{start}{i}")
        i += 1
    return out


def keep_one_of_each(docs: DataFrame, threshold: float = 0.8, n: int = 5) -> DataFrame:
    """One row of each class, the one with the smallest id; texts without words stay, each row of them. Columns as before.

    Rows with equal id and text that differ in other columns are one document: the smallest of them as JSON stays.
    """
    found = near_duplicates(docs, threshold, n)
    ours = F.struct("doc_id", "text_md5")
    first = F.min(F.when(F.col("doc_id").eqNullSafe(F.col("class_id")), ours)).alias("k")
    worded = found.where("n_shingles > 0").groupBy("class_key").agg(first).select("k.*", F.lit(False))
    blank = found.where("n_shingles = 0").select("doc_id", "text_md5", F.lit(True)).distinct()
    kept = worded.where("text_md5 IS NOT NULL").union(blank).toDF("k_id", "k_md5", "k_blank")
    own, columns = _free_names([*docs.columns, *kept.columns], 2, "__kept"), [F.col(f"`{c}`") for c in docs.columns]
    named = [f"c{i}" for i in range(len(columns))]
    marked = docs.select(*[c.alias(n) for c, n in zip(columns, named, strict=True)], docs["doc_id"].cast("long").alias(own[0]), F.md5(F.coalesce(docs["text"], F.lit(""))).alias(own[1]))
    there = marked.join(kept, marked[own[0]].eqNullSafe(kept["k_id"]) & (marked[own[1]] == kept["k_md5"]))
    row = F.struct(*named)
    one = there.where("NOT k_blank").groupBy("k_id", "k_md5").agg(F.min_by(row, F.to_json(row)).alias("r")).select("r.*")
    return there.where("k_blank").select(*named).unionByName(one).toDF(*docs.columns)


def op5_near_duplicates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return near_duplicates(spark.read.parquet(f"{sf_dir}/documents.parquet")).drop("text_md5", "class_key")
