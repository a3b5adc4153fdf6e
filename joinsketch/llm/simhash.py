"""SimHash near-duplicates: fingerprints, fuzzy Golay keys, a join by key, verification, components."""

from __future__ import annotations

from collections.abc import Iterator

import numpy as np
import pyarrow as pa
import xxhash
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import col, cut, fresh, light, read, ship, written
from .components import components
from .golay import keys
from .overlap import similar_groups, words_of

SEED = 42
#: Rows compared at a time, and edges held before they are reduced to a forest.
EDGES = 500_000
#: Rows of a tile, and one in how many nodes is looked at to find keys with more rows than that. Both decide on the work, not on the result.
TILE, LOOK = 8192, 64


def fingerprint(words: list[bytes], width: int, seed: int = SEED) -> int:
    """A bit is set if it is set in over half of the hashes of the shingles, repeats included; without words it is 0."""
    if not words:
        return 0
    digest = xxhash.xxh64_digest
    if width == 1:
        hashes = [digest(w, seed) for w in words]
    elif len(words) <= width:
        hashes = [digest(b" ".join(words), seed)]
    else:
        line, ends, at = b" ".join(words), [], -1
        for w in words:
            at += len(w) + 1
            ends.append(at)
        starts = [0, *[e + 1 for e in ends[: -width]]]
        hashes = [digest(line[a:b], seed) for a, b in zip(starts, ends[width - 1 :], strict=True)]
    bits = np.unpackbits(np.frombuffer(b"".join(hashes), np.uint8).reshape(-1, 8), axis=1)
    return int.from_bytes(np.packbits(2 * bits.sum(0, dtype=np.int64) > len(hashes)).tobytes(), "big", signed=True)


def fingerprints_column(text: Column, kinds: dict[str, tuple[int, int]]) -> Column:
    """struct of fingerprints as bigint, one per name of kinds: (words of a shingle, seed); and `same`, a hash of the words."""

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in batches:
            rows = []
            for t in texts.to_pylist():
                w = words_of(t)
                same = int.from_bytes(xxhash.xxh64_digest(b" ".join(w), SEED), "big", signed=True)
                rows.append([*(fingerprint(w, *k) for k in kinds.values()), same])
            columns = zip(*rows, strict=True) if rows else [()] * (len(kinds) + 1)
            yield pa.StructArray.from_arrays([pa.array(c, pa.int64()) for c in columns], [*kinds, "same"])

    return F.arrow_udf(run, ", ".join(f"{k} bigint" for k in [*kinds, "same"]), F.ArrowUDFType.SCALAR_ITER)(text)


def _forest(a: np.ndarray, b: np.ndarray) -> tuple[np.ndarray, np.ndarray]:
    """Edges from each node to the smallest one it reaches, instead of all edges."""
    nodes, at = np.unique(np.concatenate([a, b]), return_inverse=True)
    x, y = at[: len(a)], at[len(a) :]
    label = np.arange(len(nodes))
    while True:
        least, old = np.minimum(label[x], label[y]), label.copy()
        np.minimum.at(label, x, least)
        np.minimum.at(label, y, least)
        label = label[label]
        if (label == old).all():
            keep = label != np.arange(len(nodes))
            return nodes[keep], nodes[label[keep]]


def _links(key: np.ndarray, node: np.ndarray, code: np.ndarray, home: np.ndarray, bits: int) -> tuple[np.ndarray, np.ndarray]:
    """Links between rows of the same key of which one is home (code is unsigned): every row meets those behind it, one distance at a time."""
    out_a, out_b, held = [], [], 0
    starts = np.flatnonzero(np.r_[True, key[1:] != key[:-1]]) if len(key) else np.empty(0, np.int64)
    useful = np.maximum.reduceat(home, starts) if len(key) else home
    at = np.flatnonzero(np.repeat(useful, np.diff(np.r_[starts, len(key)])))
    step = 1
    while True:
        at = at[at < len(key) - step]
        at = at[key[at] == key[at + step]]
        if not len(at):
            break
        near = at[(home[at] | home[at + step]) & (np.bitwise_count(code[at] ^ code[at + step]) <= bits) & (node[at] != node[at + step])]
        out_a.append(node[near])
        out_b.append(node[near + step])
        held += len(near)
        if held > EDGES:
            a, b = _forest(np.concatenate(out_a), np.concatenate(out_b))
            out_a, out_b, held = [a], [b], 0
        step += 1
    if not out_a:
        return np.empty(0, np.int64), np.empty(0, np.int64)
    return _forest(np.concatenate(out_a), np.concatenate(out_b))


def tiled(rows: DataFrame, some: DataFrame) -> DataFrame:
    """rows (key, node, ...) with the keys of many rows replaced by cells: any two rows of such a key meet in a cell.

    some are the rows of one node in LOOK. A hot key's rows are dealt to tiles by their node; a cell holds two tiles,
    so that a key of n rows gives about (n / TILE)**2 / 2 tasks' worth of work instead of one task.
    """
    hot = cut(some.groupBy("key").agg(F.count(F.lit(1)).alias("n")).filter(F.col("n") * LOOK > 2 * TILE).select("key", F.ceil(F.col("n") * LOOK / TILE).cast("int").alias("tiles")))
    if hot.isEmpty():
        return rows
    mine = F.pmod(F.xxhash64("node"), F.col("tiles")).cast("int")
    others = F.when(F.col("tiles").isNull(), F.array(F.lit(-1))).otherwise(F.sequence(F.lit(0), F.col("tiles") - 1))
    placed = rows.join(light(hot), "key", "left").withColumn("mine", mine).withColumn("other", F.explode(others))
    cell = F.xxhash64("key", F.least("mine", "other"), F.greatest("mine", "other"))
    return placed.withColumn("key", F.when(F.col("tiles").isNull(), F.col("key")).otherwise(cell)).select(*rows.columns)


def link(nodes: DataFrame, node: str, candidates: list[str], verify: str, bits: int) -> DataFrame:
    """Edges (a, b) that connect just what the links connect: rows of nodes that share a fuzzy key of a candidate
    fingerprint and differ in at most `bits` bits of the fingerprint verify.

    Complete for fingerprints of which a candidate differs in 3 bits at most. Keys are sorted and compared in a
    stream; the rows of a key are held once as numbers, keys of many rows are split into tiles first, and links leave
    as a forest, so that n rows held at a time give fewer than n edges.
    """
    ship(nodes.sparkSession)

    def emit(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 4096):
                t = batch.slice(at, 4096)
                name, code = t["node"].to_numpy(), t["code"].to_numpy()
                for i in range(len(candidates)):
                    row, key, home = keys(t[f"k{i}"].to_numpy().view(np.uint64), i)
                    yield pa.RecordBatch.from_arrays([pa.array(key), pa.array(name[row]), pa.array(code[row]), pa.array(home)], ["key", "node", "code", "home"])

    def compare(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        held: list[list[np.ndarray]] = []
        for batch in _with_end(batches):
            if batch is None:
                if not held:
                    return
                ready = [np.concatenate(x) for x in zip(*held, strict=True)]
            else:
                new = [batch["key"].to_numpy(), batch["node"].to_numpy(), batch["code"].to_numpy().view(np.uint64), batch["home"].to_numpy(zero_copy_only=False)]
                if not len(new[0]):
                    continue
                held.append(new)
                last = np.searchsorted(new[0], new[0][-1])
                if not last and held[0][0][0] == new[0][-1]:
                    continue  # one key goes on
                whole = [np.concatenate(x) for x in zip(*held, strict=True)]
                cut_at = len(whole[0]) - len(new[0]) + last
                ready, held = [x[:cut_at] for x in whole], [[x[cut_at:] for x in whole]]
            a, b = _links(*ready, bits)
            if len(a):
                yield pa.RecordBatch.from_arrays([pa.array(a), pa.array(b)], ["a", "b"])

    slim = nodes.select(F.col(node).alias("node"), F.col(verify).alias("code"), *[F.col(c).alias(f"k{i}") for i, c in enumerate(candidates)])
    spread = lambda d: d.mapInArrow(emit, "key bigint, node bigint, code bigint, home boolean")
    rows = tiled(spread(slim), spread(slim.filter(F.pmod(F.xxhash64("node"), F.lit(LOOK)) == 0)))
    return rows.repartition("key").sortWithinPartitions("key").mapInArrow(compare, "a bigint, b bigint")


def _with_end(batches):
    yield from batches
    yield None


def group(prints: DataFrame, node: str, candidates: list[str], verify: str, bits: int, key: str, out: str) -> DataFrame:
    """prints with column out: the smallest non-null key of the component of their node."""
    lead = fresh(prints, "_lead")[0]
    nodes = cut(prints.groupBy(node, *[c for c in {*candidates, verify} - {node}]).agg(F.min(key).alias(lead)))
    roots = cut(components(link(nodes, node, candidates, verify, bits)))
    leads = nodes.select(F.col(node).alias("node"), lead).join(roots, "node", "left").withColumn("root", F.coalesce("root", "node"))
    least = leads.groupBy("root").agg(F.min(lead).alias("least"))
    found = leads.join(least, "root").select(F.col("node").alias(node), F.col("least").alias(out))
    return prints.join(found, node, "left")


def near_duplicates(df: DataFrame, key: str = "doc_id", text: str = "text", words: int = 3, bits: int = 3) -> DataFrame:
    """(key, fingerprint as bigint, component_id) per row: texts whose fingerprints differ in at most 3 bits are linked.

    component_id is the smallest key that a chain of links reaches, the row's own included (null keys count last).
    Null, empty and blank texts have fingerprint 0 and are linked like others. Equal fingerprints, whatever their
    number, are one node of the search.
    """
    if bits > 3:
        raise ValueError("fuzzy keys are complete for at most 3 bits")
    ship(df.sparkSession)
    fp = F.col("p.fp")
    prints = cut(df.select(col(key).cast("bigint").alias("id"), fingerprints_column(col(text), {"fp": (words, SEED)}).alias("p")).select("id", fp.alias("fp")))
    return group(prints, "fp", ["fp"], "fp", bits, "id", "component_id").select(F.col("id").alias(key), "fp", "component_id")


def candidates(nodes: DataFrame, bits: int = 3) -> DataFrame:
    """Pairs (a, b), a < b, of nodes (node, fp) whose fingerprints differ in at most 3 bits, by their Golay keys: each
    node with the first one of its fingerprint, and the first ones of different fingerprints as a forest."""
    firsts = cut(nodes.groupBy("fp").agg(F.min("node").alias("first")))
    equal = nodes.join(light(firsts), "fp").filter("node > first").select(F.col("first").alias("a"), F.col("node").alias("b"))
    end = lambda c, name: light(firsts.select(F.col("fp").alias(c), F.col("first").alias(name)))
    linked = link(firsts, "fp", ["fp"], "fp", bits).join(end("a", "x"), "a").join(end("b", "y"), "b")
    return equal.unionByName(linked.select(F.least("x", "y").alias("a"), F.greatest("x", "y").alias("b")).distinct())


def drop_near_duplicates(df: DataFrame, key: str = "doc_id", text: str = "text", words: int = 3, bits: int = 3) -> DataFrame:
    """df with one row of each group of exact and near copies: the one of smallest key (of equal ones, the first).

    Fingerprints that differ in at most 3 bits give the first candidates, the whole sets of five-word shingles decide:
    a pair is linked if, and only if, they have a Jaccard similarity of at least 0.8. Similar texts whose fingerprints
    are further apart are found by an exact filter (overlap.py), which only compares what is not connected yet. Texts
    with the same words are one node. Null and blank texts are copies of each other. Columns stay as they are.
    """
    ship(df.sparkSession)
    row, prints = fresh(df, "_row", "_prints")
    placed = written(df.withColumn(prints, fingerprints_column(col(text), {"fp": (words, SEED)})).withColumn(row, F.struct(col(key).cast("bigint").alias("k"), F.monotonically_increasing_id().alias("r"))))
    slim = placed.select(F.col(f"{row}.k").alias("k"), F.col(f"{row}.r").alias("r"), F.col(f"{prints}.same").alias("same"), F.col(f"{prints}.fp").alias("fp"))
    firsts = cut(slim.groupBy("same").agg(F.min("r").alias("node"), F.min("fp").alias("fp")))
    nodes = written(placed.select(F.col(f"{row}.r").alias("node"), col(text).alias("text")).join(light(firsts.select("node")), "node", "left_semi"))
    groups = similar_groups(nodes, candidates(firsts.select("node", "fp"), bits))
    found = slim.select("k", "r", "same").join(firsts, "same").join(groups, "node", "left").withColumn("first", F.coalesce("root", "node"))
    kept = found.groupBy("first").agg(F.min(F.struct(F.col("k").isNull(), "k", "r")).alias("best")).select(F.col("best.r").alias("kept_row"))
    return placed.join(light(cut(kept)), F.col(f"{row}.r") == F.col("kept_row"), "left_semi").select(*[col(c) for c in df.columns])


def op10_simhash_groups(spark: SparkSession, sf_dir: str) -> DataFrame:
    """doc_id, fingerprint (16 hexadecimal digits) and component_id of every document; null and empty texts have fingerprint zero."""
    found = near_duplicates(read(spark, sf_dir, "documents"))
    return found.select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("fingerprint"), "component_id")
