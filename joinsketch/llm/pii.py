"""Personal data by anchor expansion: an Aho-Corasick automaton finds cues, local parsers expand and check them.

Anchors are at-signs, plus signs, digits, URL schemes and identifier words. From each anchor a parser of one kind
walks left and right to the exact boundary of the email, address, card, phone or account number and checks it.
Every parser moves forward only, so that the time is linear in the text. Base kinds give exactly the leftmost
non-overlapping matches of their patterns; the method adds URL credentials, IBANs and cued social security numbers.
"""

from __future__ import annotations

import string
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import col, read, ship, worker_state

BASE_KINDS = ("email", "ip", "card", "phone")
KINDS = (*BASE_KINDS, "iban", "ssn", "login")
RANK = {k: i for i, k in enumerate(KINDS)}

# Fixed character sets and lengths of the contract.
LOCAL = frozenset(string.ascii_letters + string.digits + "._%+-")
HOST = frozenset(string.ascii_letters + string.digits + "-")
DIGIT = frozenset(string.digits)
PHONE = frozenset(string.digits + " ().-")
UPPER, ALNUM = frozenset(string.ascii_uppercase), frozenset(string.ascii_uppercase + string.digits)
CARD_DIGITS, PHONE_DIGITS, LARGEST_PART = range(14, 20), range(10, 16), 255

ANCHORS = {"@": "email", "+": "phone", "://": "login", "IBAN": "iban", "iban": "iban", "Iban": "iban", "SSN": "ssn", "ssn": "ssn"} | dict.fromkeys(string.digits, "digit")


def _automaton() -> ahocorasick.Automaton:
    a = ahocorasick.Automaton()
    for word, kind in ANCHORS.items():
        a.add_word(word, (kind, len(word)))
    a.make_automaton()
    return a


def _run(text: str, at: int, chars: frozenset) -> int:
    """First place from `at` on that holds none of the characters."""
    n = len(text)
    while at < n and text[at] in chars:
        at += 1
    return at


def luhn(digits: str) -> bool:
    total = 0
    for i, d in enumerate(reversed(digits)):
        v = int(d) * (1 + i % 2)
        total += v - 9 * (v > 9)
    return total % 10 == 0


def iban_valid(code: str) -> bool:
    moved = code[4:] + code[:4]
    return int("".join(str(int(c, 36)) for c in moved)) % 97 == 1


def _email(text: str, sign: int, floor: int) -> tuple[int, int] | None:
    start = sign
    while start > floor and text[start - 1] in LOCAL:
        start -= 1
    if start == sign:
        return None
    end = _run(text, sign + 1, HOST)
    if end == sign + 1:
        return None
    labels = 0
    while end < len(text) and text[end] == "." and (more := _run(text, end + 1, HOST)) > end + 1:
        end, labels = more, labels + 1
    return (start, end) if labels else None


def _dotted(text: str, at: int) -> tuple[list[tuple[int, int]], int]:
    """The runs of digits that single dots join, from `at` on, and where the chain ends."""
    runs, end = [], _run(text, at, DIGIT)
    runs.append((at, end))
    while end + 1 < len(text) and text[end] == "." and text[end + 1] in DIGIT:
        at, end = end + 1, _run(text, end + 1, DIGIT)
        runs.append((at, end))
    return runs, end


def _small(part: str) -> bool:
    part = part.lstrip("0")
    return len(part) <= 3 and int(part or "0") <= LARGEST_PART


def _spaced(text: str, at: int) -> int:
    """End of the digits from `at` on that at most one blank or hyphen each keeps apart."""
    end = at + 1
    n = len(text)
    while end < n:
        if text[end] in DIGIT:
            end += 1
        elif text[end] in " -" and end + 1 < n and text[end + 1] in DIGIT:
            end += 2
        else:
            break
    return end


def _phone(text: str, plus: int) -> int | None:
    """End of the phone number, before its digits are counted."""
    if plus + 1 >= len(text) or text[plus + 1] not in DIGIT:
        return None
    end = _run(text, plus + 2, PHONE)
    while end > plus + 2 and text[end - 1] not in DIGIT:
        end -= 1
    return end if end - (plus + 2) >= 2 else None


def _iban(text: str, at: int) -> tuple[int, int] | None:
    start = at
    while start < len(text) and start < at + 4 and text[start] in " :=.#":
        start += 1
    if len(text) < start + 15 or text[start] not in UPPER or text[start + 1] not in UPPER or text[start + 2] not in DIGIT or text[start + 3] not in DIGIT:
        return None
    code, end, cut = "", start, 0
    while end < len(text) and len(code) < 34:
        if text[end] in ALNUM:
            code += text[end]
            end += 1
            if len(code) >= 15 and iban_valid(code):
                cut = end
        elif text[end] == " " and end + 1 < len(text) and text[end + 1] in ALNUM:
            end += 1
        else:
            break
    return (start, cut) if cut else None


def _ssn(text: str, at: int) -> tuple[int, int] | None:
    start = at
    while start < len(text) and start < at + 4 and text[start] in " :=#":
        start += 1
    code = text[start : start + 11]
    shaped = len(code) == 11 and all((c == "-") if i in (3, 6) else (c in DIGIT) for i, c in enumerate(code))
    alone = start + 11 >= len(text) or text[start + 11] not in DIGIT
    return (start, start + 11) if shaped and alone and code[:3] not in ("000", "666") and code[4:6] != "00" and code[7:] != "0000" else None


def _login(text: str, scheme_end: int) -> tuple[int, int] | None:
    """user:password of a URL authority."""
    end, colon = scheme_end, False
    while end < len(text) and not text[end].isspace() and text[end] not in "/?#@\"'<>":
        colon |= text[end] == ":"
        end += 1
    return (scheme_end, end) if colon and end < len(text) and text[end] == "@" and end > scheme_end + 2 else None


def find(text: str | None) -> list[tuple[int, int, int]]:
    """(start, rank of the kind, end) in code points, in that order. Null or empty text: nothing."""
    if not text:
        return []
    out: list[tuple[int, int, int]] = []
    email_end = dotted_end = spaced_end = phone_end = 0
    for last, (kind, length) in worker_state("pii", _automaton).iter(text):
        start = last - length + 1
        if kind == "digit":
            if start >= dotted_end:
                runs, dotted_end = _dotted(text, start)
                for four in zip(*[iter(runs)] * 4, strict=False):
                    if all(_small(text[a:b]) for a, b in four):
                        out.append((four[0][0], RANK["ip"], four[3][1]))
            if start >= spaced_end:
                spaced_end = _spaced(text, start)
                if spaced_end - start >= CARD_DIGITS.start:
                    digits = text[start:spaced_end].replace(" ", "").replace("-", "")
                    if len(digits) in CARD_DIGITS and luhn(digits):
                        out.append((start, RANK["card"], spaced_end))
        elif kind == "email":
            if span := _email(text, start, email_end):
                out.append((span[0], RANK["email"], span[1]))
                email_end = span[1]
        elif kind == "phone":
            if start >= phone_end and (end := _phone(text, start)):
                phone_end = end
                if sum(c in DIGIT for c in text[start:end]) in PHONE_DIGITS:
                    out.append((start, RANK["phone"], end))
        else:
            parser = {"iban": _iban, "ssn": _ssn, "login": _login}[kind]
            if span := parser(text, last + 1):
                out.append((span[0], RANK[kind], span[1]))
    out.sort()
    return out


def span_text(spans: list[tuple[int, int, int]]) -> str:
    return ",".join(f"{KINDS[k]}:{a}:{b}" for a, k, b in spans)


def redact(text: str | None) -> str | None:
    """The text with each span, overlapping ones joined, replaced by the name of its first kind in brackets."""
    spans = find(text)
    if not spans:
        return text
    out, at, end = [], 0, 0
    for a, k, b in spans:
        if a >= end:
            out += [text[at:a] if a >= at else "", f"[{KINDS[k].upper()}]"]
        end = max(end, b)
        at = end
    return "".join([*out, text[at:]])


def _batches(f):
    def run(batches: Iterator[pa.Array]) -> Iterator[pa.Array]:
        for texts in batches:
            yield pa.array([f(t) for t in texts.to_pylist()], pa.string())

    return run


def spans_column(text: Column) -> Column:
    """Spans of a text column as kind:start:end, comma-joined."""
    return F.arrow_udf(_batches(lambda t: span_text(find(t))), "string", F.ArrowUDFType.SCALAR_ITER)(text)


def redacted_column(text: Column) -> Column:
    return F.arrow_udf(_batches(redact), "string", F.ArrowUDFType.SCALAR_ITER)(text)


def redact_documents(df: DataFrame, text: str = "text", n_chars: str | None = "n_chars") -> DataFrame:
    """df with personal data in its text replaced; every row and column stays, n_chars is counted anew.

    Null and empty texts stay as they are.
    """
    ship(df.sparkSession)
    out = df.withColumn(text, redacted_column(col(text)))
    if n_chars in df.columns:
        out = out.withColumn(n_chars, F.char_length(col(text)).cast(df.schema[n_chars].dataType))
    return out.select(*[col(c) for c in df.columns])


def op4_pii_spans(spark: SparkSession, sf_dir: str) -> DataFrame:
    """Personal data of every document: counts and digest of the base kinds, and all spans; a null text is an empty one."""
    ship(spark)
    docs = read(spark, sf_dir, "documents").select("doc_id", spans_column(F.col("text")).alias("spans"))
    parts = F.filter(F.split("spans", ","), lambda s: s != "")
    of = lambda k: F.size(F.filter(parts, lambda s: F.startswith(s, F.lit(f"{k}:")))).cast("bigint")
    base = F.filter(parts, lambda s: F.substring_index(s, ":", 1).isin(list(BASE_KINDS)))
    return docs.select("doc_id", *[of(k).alias(f"n_{k}") for k in BASE_KINDS], F.sha2(F.array_join(base, ","), 256).alias("base_sha256"), "spans")
