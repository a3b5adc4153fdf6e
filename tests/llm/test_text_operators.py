"""Quality rules, PII, BPE, secrets, packing: brute force on hard cases and on the small tables."""

import base64
import hashlib
import random
import re
import zlib

import numpy as np
from joinsketch import _tokenizer_assets as P
import pytest
import tiktoken
from hypothesis import given, settings
from hypothesis import strategies as st
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from joinsketch.llm import bpe, packing, pii, quality, secrets
from joinsketch.llm.common import read

WORD = re.compile(r"[^\x20\x09-\x0D]+")


# --- quality rules ----------------------------------------------------------------------------------------------
def counts(text):
    text = text or ""
    w = WORD.findall(text)
    grams = [tuple(w[i : i + 5]) for i in range(len(w) - 4)]
    times = {}
    for g in grams:
        times[g] = times.get(g, 0) + 1
    covered = {i + j for i, g in enumerate(grams) if times[g] > 1 for j in range(5)}
    lines = [x for x in text.split("\n") if WORD.search(x)]
    return len(w), sum(map(len, w)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(covered)


def test_counts(docs, odd):
    more = [(20, "a b c d e f a b c d e"), (21, "l\nl\n\nl \nl"), (22, "# * $ % & | < > !"), (23, "a b c d e a b c d e a b c d e")]
    df, c = quality.with_counts(docs(odd + more))
    fields = [F.col(c)[n] for n in ("n_words", "word_chars", "n_symbols")] + [F.col(c)["lines"]["dup"], F.col(c)["n_repeat_words"]]
    got = df.select("text", F.array(*fields).alias("c")).collect()
    assert len(got) == len(odd + more)
    for r in got:
        assert tuple(r.c) == counts(r.text)


def test_filter_keeps_columns_and_clean_rows(spark, docs, odd):
    df = docs(odd)
    kept = quality.filter_quality(df)
    assert kept.columns == df.columns
    assert {r.doc_id for r in kept.collect()} <= {4, 6}
    assert quality.judge(df).columns[-5:] == ["counts", "votes", "base_failed", "p_good", "kept_"]
    assert quality.filter_quality(df.limit(0)).count() == 0


def test_verdicts_agree_with_labels(spark):
    sf = "/root/testdata/sf0.01"
    judged = quality.op1_quality_rules(spark, sf).join(read(spark, sf, "labels"), "doc_id").filter("NOT base_failed").toPandas()
    good, bad = judged[judged.quality == 1], judged[judged.quality == 0]
    assert good.kept.mean() > 0.98 and bad.kept.mean() < 0.2


@pytest.mark.parametrize("hot", ["too short", "", "## $$ %% && BUY NOW !!! ## $$ %% && WIN BIG !!! << >> ** || ## $$ %% so much of it", "a b c d e f g h i j k l"])
def test_copies_are_no_evidence(spark, hot):
    """A text that makes up a third of all rows turns no verdict on the others."""
    docs = read(spark, "/root/testdata/sf0.01", "documents").select("doc_id", "text")
    copies = spark.range(500).select((-1 - F.col("id")).alias("doc_id"), F.lit(hot).alias("text"))
    verdicts = lambda df: {r.doc_id: r.kept for r in quality.judge(df).filter("doc_id >= 0").select("doc_id", "kept").collect()}
    assert verdicts(docs.union(copies)) == verdicts(docs)


def test_rejects_never_speak_for_good(spark):
    """Also where most texts get one reject and few none, a reject vote is at most silent."""
    rows = [([0, 1, 2],)] * 900 + [([1, 2, 2],)] * 60 + [([0, 0, 1],)] * 40
    model = quality.fit(spark.createDataFrame(rows, "v array<int>"), "v", 3)
    for r in model["rules"]:
        assert r["bad"] >= r["good"] - 1e-12 and 0 < r["good"] < 1 and 0 < r["bad"] < 1


def em(patterns, n, rounds):
    """The same estimation in numpy: share, rates of rejects on bad and good, posteriors of being bad, penalised log likelihoods."""
    reject, keep = (patterns == quality.REJECT) * 1.0, (patterns == quality.KEEP) * 1.0
    (a, b), (c, d), (e, f) = quality.BAD_VOTES, quality.GOOD_VOTES, quality.DOCUMENTS
    q, path = (reject.sum(1) + 0.5) / (reject.sum(1) + keep.sum(1) + 1), []

    def best(q):
        x, y = (n * q) @ reject + a, (n * (1 - q)) @ reject + c
        of_x, of_y = x + (n * q) @ keep + b, y + (n * (1 - q)) @ keep + d
        wrong = x / of_x < y / of_y
        both = (x + y) / (of_x + of_y)
        return ((n * q).sum() + e) / (n.sum() + e + f), np.where(wrong, both, x / of_x), np.where(wrong, both, y / of_y)

    share, bad, good = best(q)
    for _ in range(rounds):
        x = np.log(share) + reject @ np.log(bad) + keep @ np.log(1 - bad)
        y = np.log(1 - share) + reject @ np.log(good) + keep @ np.log(1 - good)
        prior = e * np.log(share) + f * np.log(1 - share) + (a * np.log(bad) + b * np.log(1 - bad) + c * np.log(good) + d * np.log(1 - good)).sum()
        path.append((n * np.logaddexp(x, y)).sum() + prior)
        q = 1 / (1 + np.exp(y - x))
        share, bad, good = best(q)
    return share, bad, good, path


def test_estimation_is_expectation_maximisation(spark):
    """Rates and likelihoods are those of numpy, round by round; the likelihood never falls."""
    sf = "/root/testdata/sf0.01"
    counted, c = quality.with_counts(read(spark, sf, "documents"))
    voted = counted.select(F.xxhash64("text").alias("h"), quality.base_failed(F.col(c)).alias("failed"), quality.votes(F.col(c)).alias("v"))
    distinct = voted.filter("NOT failed").select("h", "v").distinct().cache()
    model = quality.fit(distinct, "v")
    patterns, n = np.unique(np.array(distinct.toPandas().v.tolist()), axis=0, return_counts=True)
    share, bad, good, path = em(patterns, n.astype(float), quality.ROUNDS)
    assert model["share"] == pytest.approx(share, rel=1e-9)
    assert [r["bad"] for r in model["rules"]] == pytest.approx(bad.tolist(), rel=1e-9) and [r["good"] for r in model["rules"]] == pytest.approx(good.tolist(), rel=1e-9)
    assert model["path"] == pytest.approx(path, rel=1e-12) and min(np.diff(path)) > -1e-9 * abs(path[0])
    row = spark.createDataFrame([(patterns[0].tolist(),)], "v array<int>").select(quality.posterior(F.col("v"), model)).first()[0]
    score = lambda s, r: np.log(s) + sum(np.log(x) if v == quality.REJECT else np.log(1 - x) if v == quality.KEEP else 0 for v, x in zip(patterns[0], r, strict=True))
    assert row == pytest.approx(1 / (1 + np.exp(score(share, bad) - score(1 - share, good))), rel=1e-9)
    assert all(x > 0.5 for x in quality.accuracies(model).values())


def test_base_and_verdict_of_the_query(spark, small):
    """base_failed by brute force, kept by the posterior and never where the base fails."""
    texts = {r.doc_id: r.text for r in read(spark, small, "documents").collect()}
    for r in quality.op1_quality_rules(spark, small).collect():
        n, chars, symbols, dup, repeated = counts(texts[r.doc_id])
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == (n, chars, symbols, dup, repeated)
        assert r.base_failed == (n < 10 or 100 * repeated > 20 * n)
        assert r.kept == (not r.base_failed and r.p_good >= 0.5)


# --- personal data ----------------------------------------------------------------------------------------------
BASE = {"email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "card": r"[0-9]([\x20-]?[0-9])+", "phone": r"\+[0-9][\x20().0-9-]+[0-9]"}


def base_spans(text):
    out = []
    for i, (kind, pattern) in enumerate(BASE.items()):
        for m in re.finditer(pattern, text or ""):
            digits = re.sub("[^0-9]", "", m[0])
            good = {"email": lambda m: True, "ip": lambda m: all(int(x) <= 255 for x in m[0].split(".")), "card": lambda m: 14 <= len(digits) <= 19 and pii.luhn(digits), "phone": lambda m: 10 <= len(digits) <= 15}[kind](m)
            if good:
                out.append((m.start(), i, m.end()))
    return sorted(out)


def base_of(text):
    return [s for s in pii.find(text) if pii.KINDS[s[1]] in pii.BASE_KINDS]


@settings(max_examples=1500, deadline=None)
@given(st.text("0123456789.@-+ (a:", max_size=60))
def test_base_spans_are_those_of_the_patterns(text):
    assert base_of(text) == base_spans(text)


def test_cards_addresses_and_added_kinds():
    text = "4111 1111 1111 1111, 1.2.3.4.5.6.7.8, 300.1.1.1, IBAN: DE89 3704 0044 0532 0130 00 SSN 123-45-6789 https://me:pw123@host/x"
    found = {pii.KINDS[k]: text[a:b] for a, k, b in pii.find(text)}
    assert found["card"] == "4111 1111 1111 1111" and found["iban"] == "DE89 3704 0044 0532 0130 00" and found["ssn"] == "123-45-6789" and found["login"] == "me:pw123"
    assert pii.redact("write to a@b.co, now") == "write to [EMAIL], now"


def test_long_runs_take_linear_time():
    for text in ("1" * 300_000, "a@" * 150_000, "1." * 150_000, "+1" * 150_000, "a" * 300_000 + "@"):
        assert isinstance(pii.find(text), list)


def test_redaction_stage(docs, odd):
    df = docs(odd + [(30, "mail me@x.org please")])
    out = pii.redact_documents(df)
    rows = {r.doc_id: r for r in out.collect()}
    assert out.columns == df.columns and out.count() == df.count()
    assert rows[30].text == "mail [EMAIL] please" and rows[30].n_chars == 19 and rows[1].text is None and rows[2].text == ""
    assert pii.redact_documents(df.limit(0)).count() == 0


# --- byte-level BPE ---------------------------------------------------------------------------------------------
@pytest.fixture(scope="module")
def encoder():
    return bpe.Encoder(bpe.RANKS_PATH)


@pytest.fixture(scope="module")
def reference():
    with open(bpe.RANKS_PATH, "rb") as f:
        ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, f)}
    return tiktoken.Encoding("own", pat_str=P.PATTERN, mergeable_ranks=ranks, special_tokens={})


@settings(max_examples=800, deadline=None)
@given(st.text(st.one_of(st.sampled_from(" \n\t'sabcdethe1 \x1c\x85"), st.characters(exclude_categories=["Cs"])), max_size=60))
def test_bpe_is_that_of_the_library(encoder, reference, text):
    ids, decoded, n = encoder.encode(text)
    want = reference.encode_ordinary(text)
    assert ids == " ".join(map(str, want)) and decoded == text.encode() and n == len(want)


def test_appends_and_edits(encoder):
    v, rnd = encoder.vocabulary, random.Random(3)
    for _ in range(60):
        data = bytes(rnd.choice(b"abtheing  e") for _ in range(rnd.randrange(1, 150)))
        e = bpe.PrefixEncoder(v, data[:5])
        e.append(data[5:])
        assert e.ids() == v.merged(data)
        a = rnd.randrange(len(data))
        b = rnd.randrange(a, len(data) + 1)
        e.replace(a, b, b"xyz the")
        assert e.ids() == v.merged(data[:a] + b"xyz the" + data[b:])
    long = bpe.PrefixEncoder(v, b"the thing in the end " * 200)
    assert long.replace(10, 12, b"!") < 1000


def test_roundtrip_query_on_hard_cases(docs, odd, reference):
    got = docs(odd).select("text", bpe.encoded_column(F.col("text")).alias("e")).collect()
    for r in got:
        want = reference.encode_ordinary(r.text or "")
        assert r.e.ids == " ".join(map(str, want)) and bytes(r.e.decoded) == (r.text or "").encode() and r.e.n == len(want)


# --- secrets ----------------------------------------------------------------------------------------------------
def secret_spans(text):
    text = text or ""
    letters = lambda w: "".join(f"[{c}{c.upper()}]" if c.isalpha() else c for c in w)
    words = "|".join(letters(w) for w in ("password", "passwd", "secret", "token")) + "|[aA][pP][iI]_?[kK][eE][yY]"
    assign = re.compile(rf"(?:{words})[\"']?\x20*[:=]\x20*[\"']?([A-Za-z0-9+/_.=-]+)")
    out = [(m.start(), 0, "assign", m.end()) for m in assign.finditer(text) if len(m[1]) >= 12]
    out += [(m.start(), 1, "access", m.end()) for m in re.finditer("AKIA[A-Z0-9]+", text) if len(m[0]) >= 18]
    out += [(m.start(), 2, "hex", m.end()) for m in re.finditer("[0-9a-f]+", text) if len(m[0]) >= 16]
    return ",".join(f"{k}:{a}:{b}" for a, _, k, b in sorted(out))


def test_secret_spans(docs, odd):
    rnd = random.Random(5)
    parts = ["password", "Token", "API_key", "secret", "=", ": ", '"', "AKIA", "ABCDEFGHIJKLMNOPQ", "0123456789abcdef", "x", " ", "\n", "é", "abc123def456ghi", "😀"]
    texts = odd + [(100 + i, "".join(rnd.choice(parts) for _ in range(rnd.randrange(12)))) for i in range(300)]
    found = secrets.scan(docs(texts), "doc_id", "text", "source", "lang")
    got = sorted((str(r.doc_id), r.s) for r in found.select("doc_id", secrets.span_text(F.col("spans")).alias("s")).collect())
    assert got == sorted((str(i), secret_spans(t)) for i, t in texts)
    assert secrets.scan(docs(odd).limit(0), "doc_id", "text", "source", "lang").count() == 0


def test_ownership_tells_examples_from_live_ones(spark):
    rows = [(i, f"token = examplevalue{'1234'}", f"o{i}", "r") for i in range(4)] + [(9, "token = onlymine123456", "o9", "r")] + [(20 + i, "ghp_" + "a" * 40, f"o{i}", "r") for i in range(5)] + [(30, "ghp_" + "b" * 40, "o1", "r")]
    found = secrets.scan(spark.createDataFrame(rows, "id bigint, text string, owner string, repo string"), "id", "text", "owner", "repo").collect()
    verdicts = {r.id: [(s.kind, s.verdict) for s in r.spans] for r in found}
    assert verdicts[0] == [("assign", "example")] and verdicts[9] == [("assign", "live")]
    assert verdicts[20] == [("hex", "example")] and ("github", "live") in verdicts[30]


def test_repositories_alone_decide(spark):
    """One owner's value in six repositories is widely copied, in five it is not."""
    rows = [(i, "token = spreadvalue123", "me", f"r{i}") for i in range(6)] + [(10 + i, "token = fewvalues12345", "me", f"r{i}") for i in range(5)]
    found = secrets.scan(spark.createDataFrame(rows, "id bigint, text string, owner string, repo string"), "id", "text", "owner", "repo").collect()
    assert {s.verdict for r in found if r.id < 10 for s in r.spans} == {"example"} and {s.verdict for r in found if r.id >= 10 for s in r.spans} == {"live"}


# --- packing ----------------------------------------------------------------------------------------------------
def test_pieces_and_packing(spark, docs, odd):
    tokenizer = Tokenizer.from_file(packing.TOKENIZER_PATH)
    special = [(40 + i, x) for i, x in enumerate(["<|endoftext|> is a token", "hello <|endoftext|> world", "a  <|endoftext|>b c<|endoftext|>", " <|endoftext|><|endoftext|>, x"])]
    df = docs(odd + special)
    rows = packing.pack_documents(df, with_ids=True).collect()
    want = []
    for i, t in odd + special:
        ids = tokenizer.encode(t or "", add_special_tokens=False).ids + [2]
        first = len(ids) % 1024 or 1024
        starts = [0, *range(first, len(ids), 1024)]
        want += [(str(i), k, a, b - a, zlib.crc32(np.array(ids[a:b], "<u4").tobytes())) for k, (a, b) in enumerate(zip(starts, [*starts[1:], len(ids)], strict=True))]
    assert sorted((str(r.doc_id), r.piece, r.start, r.length, r.ids_crc32) for r in rows) == sorted(want)
    assert all(len(r.ids) == r.length for r in rows)
    check_sequences(rows)
    assert packing.pack_documents(df.limit(0)).count() == 0


def check_sequences(rows):
    by = {}
    for r in rows:
        by.setdefault(r.sequence_id, []).append((r.offset, r.length))
    for places in by.values():
        at = 0
        for offset, length in sorted(places):
            assert offset == at
            at += length
        assert at <= 1024
    return len(by)


def test_packing_is_tight(spark):
    rnd = random.Random(1)
    sizes = [rnd.randrange(1, 1024) for _ in range(6000)]
    rows = packing.pack(spark.createDataFrame([(n,) for n in sizes], "length bigint"), group_rows=3000).collect()
    used = check_sequences(rows)
    assert len(rows) == len(sizes) and used <= 1.02 * sum(sizes) / 1024 + 2


def test_packing_with_clashing_names(spark):
    rows = packing.pack(spark.createDataFrame([(5, "x", None), (1024, "y", 1)], "length bigint, sequence_id string, offset int")).collect()
    assert sorted((r.sequence_id, r.offset_) for r in rows) == [("x", 0), ("y", 0)] and len({r.sequence_id_ for r in rows}) == 2


def test_sum_of_squares_choice():
    bins, offsets = packing.sum_of_squares(np.array([6, 6, 4, 4]), 10)
    assert len(set(bins.tolist())) == 2 and sorted(offsets.tolist()) == [0, 0, 6, 6]


def test_digests_of_the_queries(spark, small):
    texts = {r.doc_id: r.text for r in read(spark, small, "documents").collect()}
    for r in pii.op4_pii_spans(spark, small).collect():
        spans = ",".join(f"{pii.KINDS[k]}:{a}:{b}" for a, k, b in base_spans(texts[r.doc_id]))
        assert r.base_sha256 == hashlib.sha256(spans.encode()).hexdigest()
    for r in bpe.op5_bpe_roundtrip(spark, small).collect():
        assert r.decoded_sha256 == hashlib.sha256(texts[r.doc_id].encode()).hexdigest()


def test_new_parts_are_encoded_together():
    """Ids as of each text by itself, with white space, special tokens and signs at every border; new words cost few calls."""

    class Counting:
        def __init__(self, inner):
            self.inner, self.texts = inner, 0

        def encode_batch_fast(self, texts, **k):
            self.texts += len(texts)
            return self.inner.encode_batch_fast(texts, **k)

    plain = Tokenizer.from_file(packing.TOKENIZER_PATH)
    special = [t.content for t in plain.get_added_tokens_decoder().values()]
    odd = [*special[:4], "", "\n", "\t", "x", "x,", "é", "\u0120", "\u0120a", "\xa0", "\x1c", "a\nb", "日本", "'s", "12", "|"]
    texts = ["".join(np.random.default_rng(i).choice([*odd, " ", " ", "  "], 40)) for i in range(300)] + ["", " ", " a ", "a  b\n", "\n a"]
    texts.append(" ".join(f"word{i}" for i in range(20_000)))
    encoder = packing.PieceEncoder(packing.TOKENIZER_PATH)
    want = [np.array(plain.encode(t, add_special_tokens=False).ids, "<u4").tobytes() for t in texts]
    assert list(encoder.encode_all(texts)) == want
    encoder.tokenizer = Counting(encoder.tokenizer)
    assert list(encoder.encode_all([texts[-1].replace("word", "new")])) == [np.array(plain.encode(texts[-1].replace("word", "new"), add_special_tokens=False).ids, "<u4").tobytes()]
    assert encoder.tokenizer.texts < 1000
