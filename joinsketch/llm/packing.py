"""Token pieces, and sum-of-squares packing of them into sequences of fixed length.

A piece goes to the open bin, among those it fits, that leaves the sum of squared counts of open bins per residual
gap smallest; a bin is opened only if it fits none. Pieces come in order of falling length within a group, and
groups of bounded size are packed side by side, so that one group's last bins are all that the split costs.
"""

from __future__ import annotations

import os
import sys
import zlib
from array import array
from collections.abc import Iterator
from itertools import pairwise

import numpy as np
from joinsketch import _tokenizer_assets
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .bpe import TABLE_SIZE, in_lots, split_at_blanks
from .common import col, cut, fresh, read, ship, worker_state

TOKENIZER_PATH = _tokenizer_assets.path("byte_bpe_50k.json")
SEQUENCE, END_ID = 1024, 2
#: A blank in the tokenizer's names of tokens; parts that are encoded as one text.
BLANK, TOGETHER = "\u0120", 256
#: Pieces of one group; a parameter of pack().
GROUP_ROWS = 16_384
PIECE_TYPE = "array<struct<start:bigint,length:bigint,ids_crc32:bigint,ids:array<int>>>"


class PieceEncoder:
    """Token ids of whole texts as little-endian bytes, by the tokenizer file; keeps the ids of parts seen before."""

    def __init__(self, path: str):
        os.environ["TOKENIZERS_PARALLELISM"] = "false"
        from tokenizers import Tokenizer

        self.tokenizer = Tokenizer.from_file(path)
        self.parts: dict[str, bytes] = {}
        vocabulary = self.tokenizer.get_vocab(with_added_tokens=True)
        #: Per id whether its bytes begin with a blank.
        self.blank = np.zeros(max(vocabulary.values()) + 1, bool)
        self.blank[[i for token, i in vocabulary.items() if token[0] in (" ", BLANK)]] = True

    def _encode(self, texts: list[str]) -> Iterator[bytes]:
        for e in self.tokenizer.encode_batch_fast(texts, add_special_tokens=False):
            yield _bytes_of(e.ids)

    def _learn(self, missing: set[str], firsts: set[str]) -> None:
        """Fills the table for parts (behind a blank) and first parts (their key begins with blanks, as no other part does).

        Parts without white space at their ends and blanks within are encoded many at a time, as one text: in its ids
        each begins at the only token of it that begins with a blank.
        """
        parts = self.parts
        many = [p for p in missing if p and " " not in p and not p[0].isspace() and not p[-1].isspace()]
        alone = missing.difference(many) if len(many) < len(missing) else set()
        lots = [many[i : i + TOGETHER] for i in range(0, len(many), TOGETHER)]
        for lot, ids in zip(lots, self._encode([" " + " ".join(lot) for lot in lots]), strict=True):
            at = (4 * np.flatnonzero(self.blank[np.frombuffer(ids, "<u4")])).tolist()
            if len(at) == len(lot):
                at.append(len(ids))
                parts.update(zip(lot, [ids[i:j] for i, j in pairwise(at)], strict=True))
            else:
                alone.update(lot)
        keys = [*alone, *["  " + f for f in firsts]]
        parts.update(zip(keys, self._encode([*[" " + p for p in alone], *firsts]), strict=True))

    def encode_all(self, texts: list[str]) -> Iterator[bytes]:
        for some in in_lots(texts):
            split = [split_at_blanks(t) for t in some]
            firsts = [s.pop(0) for s in split]
            begin = {f for f in firsts if f}
            used = set().union(*split)
            missing, new = used.difference(self.parts), {f for f in begin if "  " + f not in self.parts}
            if len(self.parts) + len(missing) + len(new) > TABLE_SIZE:
                self.parts.clear()
                missing, new = used, begin
            self._learn(missing, new)
            for first, rest in zip(firsts, split, strict=True):
                yield b"".join([*([self.parts["  " + first]] if first else []), *map(self.parts.__getitem__, rest)])


def _bytes_of(ids: list[int]) -> bytes:
    a = array("I", ids)
    if sys.byteorder == "big":
        a.byteswap()
    return a.tobytes()


def pieces_column(text: Column, limit: int = SEQUENCE, with_ids: bool = False, path: str = TOKENIZER_PATH) -> Column:
    """PIECE_TYPE: a text's ids and END_ID, cut if longer than limit; only the first piece may then be shorter.

    A null text is an empty one: a single piece of one id.
    """
    end = np.array([END_ID], "<u4").tobytes()

    def cuts(ids: bytes) -> list[dict]:
        n = len(ids) // 4
        starts = [0, *range(n % limit or limit, n, limit)]
        out = []
        for a, b in zip(starts, [*starts[1:], n], strict=True):
            part = ids[4 * a : 4 * b]
            out.append({"start": a, "length": b - a, "ids_crc32": zlib.crc32(part), "ids": np.frombuffer(part, "<u4").tolist() if with_ids else None})
        return out

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        encoder = worker_state(f"pieces:{path}", lambda: PieceEncoder(path))
        kind = pa.list_(pa.struct([("start", pa.int64()), ("length", pa.int64()), ("ids_crc32", pa.int64()), ("ids", pa.list_(pa.int32()))]))
        for texts in batches:
            yield pa.array([cuts(ids + end) for ids in encoder.encode_all([t or "" for t in texts.to_pylist()])], kind)

    return F.arrow_udf(run, PIECE_TYPE, F.ArrowUDFType.SCALAR_ITER)(text)


def sum_of_squares(lengths: np.ndarray, capacity: int) -> tuple[np.ndarray, np.ndarray]:
    """(bin, offset) of each length, taken in the given order; lengths are between 1 and the capacity."""
    open_bins: list[list[int]] = [[] for _ in range(capacity + 1)]  # by residual gap
    count = np.zeros(capacity + 1, np.int64)
    bins, offsets, used = np.empty(len(lengths), np.int64), np.empty(len(lengths), np.int64), 0
    for i, size in enumerate(lengths.tolist()):
        fits = count[size:]
        if fits.any():
            # moving a bin from gap g to g - size changes the sum by 2 * (count[g - size] - count[g] + 1); a full bin is open no more
            change = 2 * (count[: capacity + 1 - size] - fits + 1)
            change[0] = 1 - 2 * fits[0]
            gap = size + int(np.where(fits > 0, change, 1 << 60).argmin())
            chosen = open_bins[gap].pop()
            count[gap] -= 1
        else:
            gap, chosen = capacity, used
            used += 1
        bins[i], offsets[i] = chosen, capacity - gap
        if gap > size:
            open_bins[gap - size].append(chosen)
            count[gap - size] += 1
    return bins, offsets


def pack(pieces: DataFrame, length: str = "length", capacity: int = SEQUENCE, group_rows: int = GROUP_ROWS) -> DataFrame:
    """pieces with sequence_id (long) and offset (long): rows of one sequence_id lie gapless from 0 and fill at most capacity.

    Lengths must be between 1 and capacity. Rows of that length get a sequence of their own; the others are dealt
    to groups of about group_rows by their place in the input, whatever their values, so that ties, repeated rows
    and nulls in other columns change nothing. An empty input gives an empty result. Where pieces has a column
    named sequence_id or offset, the new one ends in an underscore.
    """
    sequence, offset, uid, group = fresh(pieces, "sequence_id", "offset", "_uid", "_group")
    placed = cut(pieces.withColumn(uid, F.monotonically_increasing_id()))
    ship(pieces.sparkSession)
    zero = F.lit(0).cast("bigint")
    full = placed.filter(col(length) >= capacity).withColumn(sequence, -F.col(uid) - 1).withColumn(offset, zero)
    rest = placed.filter(col(length) < capacity)
    groups = max(1, -(-rest.count() // group_rows))
    rest = rest.withColumn(group, F.pmod(F.xxhash64(uid), F.lit(groups)).cast("int"))

    def place(table: pa.Table) -> pa.Table:
        lengths, ids = table[length].to_numpy(), table[uid].to_numpy()
        order = np.lexsort((ids, -lengths))
        bins, offsets = sum_of_squares(lengths[order], capacity)
        table = table.take(pa.array(order))
        number = (np.int64(table[group][0].as_py()) << 32) + bins
        return table.append_column(sequence, pa.array(number)).append_column(offset, pa.array(offsets))

    schema = rest.withColumn(sequence, zero).withColumn(offset, zero).schema
    packed = rest.groupBy(group).applyInArrow(place, schema)
    columns = [*[col(c) for c in pieces.columns], sequence, offset]
    return packed.select(*columns).unionByName(full.select(*columns))


def pack_documents(df: DataFrame, key: str = "doc_id", text: str = "text", with_ids: bool = False) -> DataFrame:
    """Per piece of every document: key, piece, start, length, ids_crc32, (ids,) sequence_id, offset.

    Every row of df gives at least one piece, also if its text is null or empty; repeated rows give theirs again.
    """
    ship(df.sparkSession)
    exploded = df.select(col(key).alias(key), F.posexplode(pieces_column(col(text), SEQUENCE, with_ids)).alias("piece", "p"))
    more = ["p.ids"] if with_ids else []
    return pack(exploded.select(key, "piece", "p.start", "p.length", "p.ids_crc32", *more))


def op2_pack_documents(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Pieces of all documents with their places in sequences of 1024 tokens; a null text is an empty one."""
    return pack_documents(read(spark, sf_dir, "documents"))
