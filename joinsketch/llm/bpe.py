"""Byte-level BPE by prefix dynamic programming, and pieces of token ids.

The encoding of a byte string is determined by one number per prefix: the last token of that prefix's encoding.
Exactly one token that ends the prefix forms a valid pair with the last token before it, so that each prefix is
solved from shorter ones, appends only add prefixes, and an edit is solved again only until the old numbers recur.
"""

from __future__ import annotations

import base64
import hashlib
import re
from collections.abc import Iterator

from joinsketch import _tokenizer_assets
import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import read, ship, worker_state

RANKS_PATH = _tokenizer_assets.path("byte_bpe_50k.tiktoken")
#: Entries of a worker's table of encoded words; it is emptied when full, results do not depend on it.
TABLE_SIZE = 600_000
#: The same for pairs of tokens.
PAIRS = 1_000_000
NEVER = 1 << 60
#: Characters that are split at a time.
LOT = 2_000_000


class Vocabulary:
    """Ranks of tokens, and whether one token may follow another in an encoding."""

    def __init__(self, ranks: dict[bytes, int]):
        self.ranks, self.tokens = ranks, {i: b for b, i in ranks.items()}
        self.longest = max(map(len, ranks), default=1)
        self._pairs: dict[tuple[int, int], bool] = {}
        self._histories: dict[int, tuple[list, list, bool]] = {}

    @classmethod
    def load(cls, path: str) -> Vocabulary:
        with open(path, "rb") as f:
            return cls({base64.b64decode(a): int(b) for a, b in map(bytes.split, f)})

    def merged(self, data: bytes) -> list[int]:
        """The encoding by definition: merge the neighbours of lowest rank, leftmost first, until none can merge."""
        parts = [data[i : i + 1] for i in range(len(data))]
        while len(parts) > 1:
            rank, i = min((self.ranks.get(a + b, NEVER), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)))
            if rank == NEVER:
                break
            parts[i : i + 2] = [parts[i] + parts[i + 1]]
        return [self.ranks[p] for p in parts]

    def _edges(self, token: int) -> tuple[list, list, bool]:
        """What stands at the token's left and right edge while its bytes merge: (bytes, born, gone); and whether it ends whole.

        Times are the largest rank merged so far.
        """
        known = self._histories.get(token)
        if known is None:
            data = self.tokens[token]
            parts, now, left, right = [data[i : i + 1] for i in range(len(data))], -1, [], []
            born = [-1, -1]
            while len(parts) > 1:
                rank, i = min((self.ranks.get(a + b, NEVER), i) for i, (a, b) in enumerate(zip(parts, parts[1:], strict=False)))
                if rank == NEVER:
                    break
                now = max(now, rank)
                if i == 0:
                    left.append((parts[0], born[0], now))
                    born[0] = now
                if i == len(parts) - 2:
                    right.append((parts[-1], born[1], now))
                    born[1] = now
                parts[i : i + 2] = [parts[i] + parts[i + 1]]
            known = self._histories[token] = ([*left, (parts[0], born[0], NEVER)], [*right, (parts[-1], born[1], NEVER)], len(parts) == 1)
        return known

    def stands(self, token: int) -> bool:
        """Whether the token's bytes encode to just this token."""
        return self._edges(token)[2]

    def valid_pair(self, a: int, b: int) -> bool:
        """Whether the two tokens' bytes encode to just these tokens.

        They do unless two parts that meet at the border while both exist can merge before either is gone. Of merges
        with the same rank the one further left comes first.
        """
        known = self._pairs.get((a, b))
        if known is None:
            if len(self._pairs) > PAIRS:
                self._pairs.clear()
            (_, right, whole), (left, _, whole_too) = self._edges(a), self._edges(b)
            known = whole and whole_too
            if known:
                for x, x_born, x_gone in right:
                    for y, y_born, y_gone in left:
                        if x_born < y_gone and y_born < x_gone and (m := self.ranks.get(x + y)) is not None and m < x_gone and m <= y_gone:
                            known = False
            self._pairs[a, b] = known
        return known


class PrefixEncoder:
    """Encoding of one growing or edited byte string."""

    def __init__(self, vocabulary: Vocabulary, data: bytes = b""):
        self.vocabulary, self.data, self.last = vocabulary, b"", [-1]
        self.append(data)

    def append(self, more: bytes) -> None:
        """Adds bytes at the end; what was solved stays."""
        begin, self.data = len(self.data) + 1, self.data + more
        self._solve(begin, len(self.data))

    def _solve(self, begin: int, stop: int) -> None:
        """Last tokens of the prefixes of these lengths; shorter prefixes are solved."""
        v, data, last, longest = self.vocabulary, self.data, self.last, self.vocabulary.longest
        rank, known = v.ranks.get, v._pairs.get
        for end in range(begin, stop + 1):
            for start in range(end - longest if end > longest else 0, end):
                token = rank(data[start:end])
                if token is not None:
                    if start:
                        valid = known((last[start], token))
                        if valid or (valid is None and v.valid_pair(last[start], token)):
                            break
                    elif v.stands(token):
                        break
            else:
                raise ValueError("the vocabulary lacks a byte")
            last.append(token)

    def truncate(self, length: int) -> None:
        """Keeps the first bytes; their prefixes stay solved."""
        self.data, self.last = self.data[:length], self.last[: length + 1]

    def replace(self, start: int, stop: int, new: bytes) -> int:
        """Puts new bytes in place of start:stop; returns how many prefixes had to be solved again.

        Behind the edit, once as many numbers in a row as the longest token has bytes are as before, all are.
        """
        old, shift = self.last, len(new) - (stop - start)
        self.data = self.data[:start] + new + self.data[stop:]
        self.last = old[: start + 1]
        same = 0
        for end in range(start + 1, len(self.data) + 1):
            if same >= self.vocabulary.longest:
                self.last += old[end - shift :]
                return end - start - 1
            self._solve(end, end)
            behind = end - shift > stop and end > start + len(new)
            same = same + 1 if behind and old[end - shift] == self.last[end] else 0
        return len(self.data) - start

    def ids(self) -> list[int]:
        out, at = [], len(self.data)
        while at:
            out.append(self.last[at])
            at -= len(self.vocabulary.tokens[self.last[at]])
        return out[::-1]


def encode_words(vocabulary: Vocabulary, words: list[bytes]) -> list[list[int]]:
    """Encodings of matches in sorted order: each starts from the prefix that it shares with the one before.

    A match that is a token is that token.
    """
    out, encoder = [], PrefixEncoder(vocabulary)
    for word in words:
        whole = vocabulary.ranks.get(word)
        if whole is not None:
            out.append([whole])
            continue
        before = encoder.data
        shared = 0
        for x, y in zip(before, word, strict=False):
            if x != y:
                break
            shared += 1
        encoder.truncate(shared)
        encoder.append(word[shared:])
        out.append(encoder.ids())
    return out


#: A blank next to other white space; elsewhere every blank begins a new match of the pattern.
_LOOSE_BLANK = re.compile(r" (?:(?<=\s )|(?=\s))")
_TIGHT_BLANK = re.compile(r"(?<=\S) (?=\S)")


def split_at_blanks(text: str) -> list[str]:
    """Parts that the pattern never joins: each blank between two other characters begins a match.

    All parts but the first have lost that blank.
    """
    return _TIGHT_BLANK.split(text) if _LOOSE_BLANK.search(text) else text.split(" ")


class Encoder:
    """Encodes texts as ids in decimal, and decodes them; keeps what it knows about words and parts."""

    def __init__(self, path: str):
        self.vocabulary = Vocabulary.load(path)
        self.words: dict[str, tuple[str, bytes]] = {}
        self.parts: dict[str, tuple[str, bytes]] = {}
        self.pattern = regex.compile(_tokenizer_assets.PATTERN)

    def _matches(self, part: str) -> list[str]:
        """Matches of the pattern; a blank and plain letters are one, as are those before a comma or full stop."""
        if part.isascii() and part[:1] == " ":
            if part[1:].isalpha():
                return [part]
            if part[-1] in ",." and part[1:-1].isalpha():
                return [part[:-1], part[-1]]
        return self.pattern.findall(part)

    def _learn(self, parts: set[str], first: set[str]) -> None:
        """Fills the tables for parts (behind a blank) and first parts (kept under a key that no part has)."""
        if len(self.parts) > TABLE_SIZE:
            self.parts.clear()
        if len(self.words) > TABLE_SIZE:
            self.words.clear()
        missing = [(p, " " + p) for p in parts.difference(self.parts)] + [("  " + p, p) for p in first if "  " + p not in self.parts]
        matches = [(key, self._matches(text)) for key, text in missing]
        words, tokens = self.words, self.vocabulary.tokens
        new = sorted({m.encode(): m for _, ms in matches for m in ms if m not in words}.items())
        for (_, m), ids in zip(new, encode_words(self.vocabulary, [w for w, _ in new]), strict=True):
            words[m] = (" ".join(map(str, ids)), b"".join([tokens[i] for i in ids]))
        for key, ms in matches:
            if len(ms) == 1:
                self.parts[key] = words[ms[0]]
            else:
                done = [words[m] for m in ms]
                self.parts[key] = " ".join([d[0] for d in done]), b"".join([d[1] for d in done])

    def encode_all(self, texts: list[str]) -> Iterator[tuple[str, bytes, int]]:
        """Per text: ids in decimal joined by blanks, the bytes that they decode to, their number."""
        for some in in_lots(texts):
            split = [split_at_blanks(t) for t in some]
            firsts = [s.pop(0) for s in split]
            self._learn(set().union(*split), {f for f in firsts if f})
            for first, rest in zip(firsts, split, strict=True):
                done = [self.parts["  " + first]] if first else []
                done += map(self.parts.__getitem__, rest)
                ids = " ".join([d[0] for d in done])
                yield ids, b"".join([d[1] for d in done]), ids.count(" ") + 1 if ids else 0

    def encode(self, text: str) -> tuple[str, bytes, int]:
        return next(self.encode_all([text]))


def in_lots(texts: list[str]) -> Iterator[list[str]]:
    """Lists of texts of about LOT characters; a longer text is a list of its own."""
    lot, size = [], 0
    for t in texts:
        if lot and size + len(t) > LOT:
            yield lot
            lot, size = [], 0
        lot.append(t)
        size += len(t)
    if lot:
        yield lot


def encoded_column(text: Column, path: str = RANKS_PATH) -> Column:
    """struct<ids string, decoded binary, n bigint>; a null text is encoded like an empty one."""

    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        encoder = worker_state(f"bpe:{path}", lambda: Encoder(path))
        for texts in batches:
            ids, decoded, n = zip(*encoder.encode_all([t or "" for t in texts.to_pylist()]), strict=True) if len(texts) else ((), (), ())
            yield pa.StructArray.from_arrays([pa.array(ids, pa.string()), pa.array(decoded, pa.binary()), pa.array(n, pa.int64())], ["ids", "decoded", "n"])

    return F.arrow_udf(run, "ids string, decoded binary, n bigint", F.ArrowUDFType.SCALAR_ITER)(text)


def digest_column(text: Column, path: str = RANKS_PATH) -> Column:
    """struct<n, ids_sha256, decoded_sha256>: digests are taken where the ids are made, so that only they leave the worker."""
    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        encoder = worker_state(f"bpe:{path}", lambda: Encoder(path))
        for texts in batches:
            rows = [(n, hashlib.sha256(ids.encode()).hexdigest(), hashlib.sha256(decoded).hexdigest()) for ids, decoded, n in encoder.encode_all([t or "" for t in texts.to_pylist()])]
            n, a, b = zip(*rows, strict=True) if rows else ((), (), ())
            yield pa.StructArray.from_arrays([pa.array(n, pa.int64()), pa.array(a, pa.string()), pa.array(b, pa.string())], ["n", "ids_sha256", "decoded_sha256"])

    return F.arrow_udf(run, "n bigint, ids_sha256 string, decoded_sha256 string", F.ArrowUDFType.SCALAR_ITER)(text)


def op5_bpe_roundtrip(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Number of tokens, digest of the ids and digest of the bytes they decode to, of every document; a null text is an empty one."""
    ship(spark)
    docs = read(spark, sf_dir, "documents").select("doc_id", digest_column(F.col("text")).alias("d"))
    return docs.select("doc_id", F.col("d.n").alias("n_tokens"), "d.ids_sha256", "d.decoded_sha256")
