"""Hash columns: one deterministic, ordered hash per join-key class.

A hash is a 52-bit whole number h; its place in the unit interval is (h + 1) / 2**52, exact in double precision.
The salt names the class of a join key: both sides of a join share it, two attributes of one fact table never do,
or equal values of both would meet in the same places. An empty salt gives one global hash.
"""

from __future__ import annotations

from pyspark.sql import Column
from pyspark.sql import functions as F

BITS = 52
UNIT = float(1 << BITS)
FAMILIES = ("md5_52", "xx64")


def canonical_text(*cols: Column | str) -> Column:
    """Text of one value, or of several with their lengths, so that ('a', 'bc') and ('ab', 'c') differ."""
    texts = [(F.col(c) if isinstance(c, str) else c).cast("string") for c in cols]
    if len(texts) == 1:
        return texts[0]
    parts = []
    for t in texts:
        parts += [F.char_length(t).cast("string"), F.lit(":"), t, F.lit("|")]
    return F.concat(*parts[:-1])


def hash_col(*cols: Column | str, salt: str = "", family: str = "md5_52") -> Column:
    """52-bit hash of the values, null if one of them is null.

    md5_52 is the same in every engine that has MD5 (integers and strings only, as engines print others in
    different ways); xx64 is several times faster and Spark's own.
    """
    text = canonical_text(*cols)
    if family == "md5_52":
        return F.conv(F.substring(F.md5(F.concat(F.lit(salt), text)), 1, 13), 16, 10).cast("bigint")
    if family == "xx64":
        return F.when(text.isNotNull(), F.shiftrightunsigned(F.xxhash64(text, F.lit(salt)), 64 - BITS))
    raise ValueError(f"family is one of {FAMILIES}")


def unit(h: Column | str) -> Column:
    return ((F.col(h) if isinstance(h, str) else h) + 1) / F.lit(UNIT)
