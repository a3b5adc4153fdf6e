"""Pairs of texts whose sets of five-word shingles have Jaccard similarity of at least 0.8: none escapes, none below enters.

In any one order of all shingles, two such sets share a shingle among the first m - ceil(0.8 m) + 1 of each (m is the
size of the set). Texts meet by these shingles; sizes, places and the number of shingles by which a pair meets exclude
most pairs, and the whole sets of the rest are compared. The order puts shingles that are frequent in a sample of bounded
size (SAMPLE texts, the FREQUENT most frequent shingles) last: it decides on the work, never on the result.
"""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from .common import cut, light, release, ship
from .components import components

# Fixed values of the contract: words of a shingle, least similarity as a fraction.
WIDTH, LEAST, OUT_OF = 5, 4, 5
SEED = 42
#: Texts whose shingles are counted, and the most frequent ones that are remembered.
SAMPLE, FREQUENT = 16_000, 200_000
#: Texts that a worker holds as shingles at a time.
LOT = 512
#: Early keys that are asked of a pair where similar sets share as many.
ASKED = 2
#: Pairs held before they leave, and one in how many shingles is used to find large groups first.
HELD, FIRST = 500_000, 2
#: Parts into which the partners of one text are split for comparison.
PARTS = 64
_FACTORS = [np.uint64(xxhash.xxh64_intdigest(b"place %d" % i) | 1) for i in range(WIDTH + 1)]


def words_of(text: str | None) -> list[bytes]:
    """Words between ASCII white space, A-Z in lower case."""
    return (text or "").encode().lower().split()


def shingles(text: str | None) -> np.ndarray:
    """Sorted 64-bit hashes of the distinct shingles; a text of fewer words is one shingle, one without words has none."""
    words = words_of(text)
    if not words:
        return np.empty(0, np.uint64)
    if len(words) < WIDTH:
        return np.array([xxhash.xxh64_intdigest(b" ".join(words), SEED)], np.uint64)
    digest = xxhash.xxh64_digest
    h = np.frombuffer(b"".join([digest(w, SEED) for w in words]), ">u8").astype(np.uint64)
    n = len(words) - WIDTH + 1
    s = h[:n] * _FACTORS[0]
    for i in range(1, WIDTH):
        s += h[i : i + n] * _FACTORS[i]
    s = (s ^ (s >> np.uint64(29))) * _FACTORS[WIDTH]
    return np.unique(s ^ (s >> np.uint64(32)))


def similar(x: np.ndarray, y: np.ndarray) -> bool:
    both = len(np.intersect1d(x, y, assume_unique=True))
    return both > 0 and OUT_OF * both >= LEAST * (len(x) + len(y) - both)


def _possible(m, n, i, j):
    """Whether sets of m and n shingles that share those at places i and j can be similar."""
    most = np.minimum(i, j) + np.minimum(m - i, n - j)
    return (OUT_OF * np.minimum(m, n) >= LEAST * np.maximum(m, n)) & ((LEAST + OUT_OF) * most >= LEAST * (m + n))


def _need(m, n):
    """How many shingles similar sets of m and n share at least."""
    return -(-LEAST * (m + n) // (LEAST + OUT_OF))


def _early(m, n, i, j):
    """Whether the shingles at places i and j can be among the first _asked(m, n) that similar sets of m and n share:
    at most that many, less one, come before them, and behind them lie no more than the shorter rest of a set."""
    return np.minimum(m - i, n - j) + _asked(m, n) - 1 >= _need(m, n)


def _lots(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    """The batches in slices of at most LOT rows, so that memory follows a slice."""
    for batch in batches:
        for at in range(0, batch.num_rows, LOT):
            yield batch.slice(at, LOT)


def frequent(nodes: DataFrame) -> tuple[np.ndarray, np.ndarray]:
    """Shingles that occur in two texts or more of a sample, sorted, and their counts: bounded, whatever the corpus."""

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _lots(batches):
            yield pa.RecordBatch.from_arrays([pa.array(np.concatenate([shingles(x) for x in t["text"].to_pylist()]).view(np.int64))], ["s"])

    every = max(1, nodes.count() // SAMPLE)
    counts = nodes.filter(F.pmod(F.xxhash64("node"), F.lit(every)) == 0).select("text").mapInArrow(emit, "s bigint").groupBy("s").agg(F.count(F.lit(1)).alias("n"))
    table = counts.filter("n > 1").orderBy(F.desc("n"), "s").limit(FREQUENT).toArrow()
    s, n = table["s"].to_numpy().view(np.uint64), table["n"].to_numpy()
    order = np.argsort(s)
    return s[order], n[order]


def prefixes(nodes: DataFrame, hot: tuple[np.ndarray, np.ndarray]) -> DataFrame:
    """(key, node, size, place): the first shingles of each text in the order, by which similar texts must meet."""
    found, times = hot

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for t in _lots(batches):
            keys, sizes = [], []
            for text in t["text"].to_pylist():
                s = shingles(text)
                sizes.append(len(s))
                if len(found):
                    near = np.minimum(np.searchsorted(found, s), len(found) - 1)
                    s = s[np.argsort(np.where(found[near] == s, times[near], 0), kind="stable")]
                keys.append(s[: len(s) - -(-LEAST * len(s) // OUT_OF) + 1])
            many = np.array([len(k) for k in keys])
            places = np.concatenate([np.arange(n, dtype=np.int32) for n in many])
            columns = [np.concatenate(keys).view(np.int64), np.repeat(t["node"].to_numpy(), many), np.repeat(np.array(sizes, np.int32), many), places]
            yield pa.RecordBatch.from_arrays([pa.array(c) for c in columns], ["key", "node", "size", "place"])

    return nodes.select("node", "text").mapInArrow(emit, "key bigint, node bigint, size int, place int")


def _whole_keys(batches: Iterator[pa.RecordBatch], names: list[str]) -> Iterator[list[np.ndarray]]:
    """The sorted batches as arrays in which no key is torn apart."""
    rest = None
    for batch in batches:
        new = [batch[n].to_numpy() for n in names]
        if not len(new[0]):
            continue
        ready = new if rest is None else [np.concatenate(x) for x in zip(rest, new, strict=True)]
        last = np.searchsorted(ready[0], ready[0][-1])
        rest = [x[last:] for x in ready]
        if last:
            yield [x[:last] for x in ready]
    if rest is not None:
        yield rest


def _least_met(m, n):
    """By how many keys similar sets of m and n shingles meet at least: what they share up to the earlier end of their
    two prefixes are keys of both, and behind it lies no more than the longer rest of a set."""
    return np.maximum(1, _need(m, n) - (-(-LEAST * np.maximum(m, n) // OUT_OF) - 1))


def _asked(m, n):
    """How many early keys a pair must share to be compared: more would exclude more pairs at each key, but let more keys count as early."""
    return np.minimum(ASKED, _least_met(m, n))


PAIRS = "a bigint, b bigint, least int, met bigint"


def _pair_batch(pairs: list[tuple[np.ndarray, np.ndarray, np.ndarray]]) -> pa.RecordBatch:
    """Nodes a and b and the keys they need, with the number of keys by which they meet here."""
    x, y, least = (np.concatenate(c) for c in zip(*pairs, strict=True))
    both, met = np.unique(np.stack([np.minimum(x, y), np.maximum(x, y), least]), axis=1, return_counts=True)
    return pa.RecordBatch.from_arrays([pa.array(both[0]), pa.array(both[1]), pa.array(both[2].astype(np.int32)), pa.array(met)], ["a", "b", "least", "met"])


def _met(pairs: DataFrame, share: int = 1) -> DataFrame:
    """The pairs that meet by enough keys, of which one in `share` was looked at."""
    return pairs.groupBy("a", "b", "least").agg(F.sum("met").alias("met")).filter(F.col("met") * share >= F.col("least")).select("a", "b")


def _stars(postings: DataFrame) -> DataFrame:
    """Likely pairs of each text with the text of a key where the key comes first, of different labels, for one in FIRST keys.

    A text that others were made from has few shingles of its own, so that what it shares with its copies comes early in it.
    """

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for key, place, node, size, label in _whole_keys(batches, ["key", "place", "node", "size", "label"]):
            first = np.searchsorted(key, key)
            near = np.flatnonzero((label != label[first]) & _possible(size, size[first], place, place[first]))
            if len(near):
                yield _pair_batch([(node[near], node[first[near]], _least_met(size[near], size[first[near]]))])

    rows = postings.filter(F.col("key") % FIRST == 0).repartition("key").sortWithinPartitions("key", "place", "node")
    return rows.mapInArrow(compare, PAIRS).select("a", "b").distinct()


def _rest(postings: DataFrame) -> DataFrame:
    """All possible pairs of texts with different labels."""

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        out, held = [], 0
        for key, size, node, place, label in _whole_keys(batches, ["key", "size", "node", "place", "label"]):
            starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]])
            mixed = np.minimum.reduceat(label, starts) != np.maximum.reduceat(label, starts)
            at = np.flatnonzero(np.repeat(mixed, np.diff(np.r_[starts, len(key)])))
            step = 1
            while True:
                at = at[at < len(key) - step]
                at = at[(key[at] == key[at + step]) & (OUT_OF * size[at] >= LEAST * size[at + step])]
                if not len(at):
                    break
                near = at[(label[at] != label[at + step]) & _early(size[at], size[at + step], place[at], place[at + step])]
                if len(near):
                    out.append((node[near], node[near + step], _asked(size[near], size[near + step])))
                    held += len(near)
                if held > HELD:
                    yield _pair_batch(out)
                    out, held = [], 0
                step += 1
        if held:
            yield _pair_batch(out)

    rows = postings.repartition("key").sortWithinPartitions("key", "size")
    return _met(rows.mapInArrow(compare, PAIRS))


def verified(pairs: DataFrame, nodes: DataFrame) -> DataFrame:
    """The pairs (a, b) of nodes whose texts are similar by their whole sets.

    The text of a is moved once for up to PARTS parts of its partners, however many there are.
    """

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        first, mine = None, None
        for batch in _lots(batches):
            a, b = [], []
            for x, part, node, text in zip(*(batch[c].to_pylist() for c in ("a", "part", "node", "text")), strict=True):
                if (x, part) != first:
                    first, mine = (x, part), shingles(text)
                elif similar(mine, shingles(text)):
                    a.append(x)
                    b.append(node)
            if a:
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.int64()), pa.array(b, pa.int64())], ["a", "b"])

    parted = pairs.withColumn("part", F.pmod(F.xxhash64("b"), F.lit(PARTS)).cast("int"))
    ends = parted.select("a", "part", F.col("a").alias("node")).distinct().unionByName(parted.select("a", "part", F.col("b").alias("node")))
    # a < b: of the rows with the same a and part the text of a comes first
    rows = nodes.join(light(ends), "node").select("a", "part", "node", "text").repartition("a", "part").sortWithinPartitions("a", "part", "node")
    return cut(rows.mapInArrow(compare, "a bigint, b bigint"))


def similar_groups(nodes: DataFrame, likely: DataFrame) -> DataFrame:
    """(node, root) for nodes (node bigint, text string, of distinct texts) that chains of similar pairs connect.

    likely are pairs (a, b), a < b, that are compared first, then come pairs with the first node of a key: what these
    connect need not be compared again, so that a large group of near copies does not leave as its square. Both decide
    on the work, not on the result.
    """
    ship(nodes.sparkSession)
    likely = cut(likely)
    release(nodes.sparkSession)
    similar = verified(likely, nodes)
    postings = prefixes(nodes, frequent(nodes))
    for pairs in (_stars, _rest):
        roots = cut(components(similar))
        labelled = postings.join(light(roots), "node", "left").withColumn("label", F.coalesce("root", "node"))
        found = cut(pairs(labelled))
        release(nodes.sparkSession)
        similar = similar.unionByName(verified(found, nodes))
    return components(similar)
