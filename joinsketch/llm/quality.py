"""Weak supervision of document quality: rules vote or abstain, expectation-maximisation weighs them.

Each rule looks at counts of one text and says keep, reject or nothing. The counts of distinct vote patterns (at
most 3 to the power of the number of rules, whatever the corpus size) are all that the estimation needs. It
estimates, without labels, how often each rule that votes rejects bad and good documents, and a document is kept when
its posterior probability of being good is at least one half. An abstention says nothing about a document: rates are
conditional on voting in both steps, so that each round raises one likelihood (times fixed, small priors).
Evidence is one vote pattern per distinct text that passes the base: copies are no new evidence, and what the base
turns away needs no verdict. No rule may reject good documents more often than bad ones, so that the classes keep their names.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import WORD_GAP, col, cut, fresh, let, read, written

# Fixed values of the contract: window length, fewest words, largest share of repeated words in percent.
WINDOW, FEWEST_WORDS, MOST_REPEATED = 5, 10, 20
#: Frequent function words; a text in one of these languages holds some of them.
FUNCTION_WORDS = "the of and to in that is for with der die und das den von mit ist le la les et des une que pour de el los las y en por con se".split()
REJECT, ABSTAIN, KEEP = 0, 1, 2
RULES = ("symbols", "capitals", "function_words", "repetition", "repeated_lines", "word_length", "exclamations", "length")
ROUNDS = 50
#: Priors as pseudo-votes of one rule (reject, keep) on bad and on good documents, and pseudo-documents (bad, good): fixed counts that any corpus outweighs.
BAD_VOTES, GOOD_VOTES, DOCUMENTS = (2.0, 2.0), (1.0, 9.0), (1.0, 9.0)


def _count(text: Column, kinds: str) -> Column:
    return F.char_length(F.regexp_replace(text, f"[^{kinds}]+", "")).cast("bigint")


def _repeated_words(windows: Column) -> Column:
    """Words covered by windows that occur twice or more: sort (hash, place), keep equal neighbours, add up the cover."""
    with_place = F.transform(windows, lambda h, i: F.struct(h.alias("h"), i.alias("i")))

    def places(s):
        twice = F.filter(s, lambda x, k: F.coalesce(F.get(s, k - 1)["h"] == x["h"], F.lit(False)) | F.coalesce(F.get(s, k + 1)["h"] == x["h"], F.lit(False)))
        return F.sort_array(F.transform(twice, lambda x: x["i"]))

    def cover(p):
        start = F.struct(F.lit(0).alias("end"), F.lit(0).alias("n"))
        return F.aggregate(p, start, lambda a, i: F.struct((i + WINDOW).alias("end"), (a["n"] + i + WINDOW - F.greatest(i, a["end"])).alias("n")), lambda a: a["n"])

    return cover(let(F.sort_array(with_place), places))


def with_counts(df: DataFrame, text: str = "text") -> tuple[DataFrame, str]:
    """df with a struct column of counts, and that column's name.

    A null text has no words. Windows are compared by 64-bit hashes of word hashes.
    """
    words, marks, hashes, windows, counts = fresh(df, "_words", "_marks", "_hashes", "_windows", "_counts")
    t = F.coalesce(col(text), F.lit(""))
    out = df.withColumn(words, F.array_remove(F.split(t, WORD_GAP), ""))
    out = out.withColumn(marks, F.regexp_replace(t, "[^#*$%&|<>!\\p{Lu}]+", ""))
    out = out.withColumn(hashes, F.transform(words, lambda w: F.xxhash64(w)))
    last = F.size(hashes) - WINDOW
    places = F.when(last >= 0, F.sequence(F.lit(0), last)).otherwise(F.array().cast("array<int>"))
    out = out.withColumn(windows, F.transform(places, lambda i: F.xxhash64(*[F.get(F.col(hashes), i + j) for j in range(WINDOW)])))
    lines = F.filter(F.split(t, "\n"), lambda x: F.rlike(x, F.lit("[^\\x20\\x09-\\x0D]")))
    # explode() of one struct keeps the optimiser from copying these expressions into every later use of a count.
    once = F.array(
        F.struct(
            F.size(words).cast("bigint").alias("n_words"),
            F.char_length(F.array_join(words, "")).cast("bigint").alias("word_chars"),
            _count(F.col(marks), "#*$%&|<>").alias("n_symbols"),
            let(lines, lambda x: F.struct(F.size(x).cast("bigint").alias("n"), (F.size(x) - F.size(F.array_distinct(x))).cast("bigint").alias("dup"))).alias("lines"),
            F.when(F.size(F.array_distinct(windows)) == F.size(windows), F.lit(0)).otherwise(_repeated_words(F.col(windows))).cast("bigint").alias("n_repeat_words"),
            _count(F.col(marks), "!").alias("n_exclaim"),
            _count(F.col(marks), "\\p{Lu}").alias("n_upper"),
            F.size(F.array_intersect(F.transform(words, F.lower), F.array(*map(F.lit, FUNCTION_WORDS)))).cast("bigint").alias("n_function"),
        ),
    )
    return out.select(*[col(c) for c in df.columns], F.explode(once).alias(counts)), counts


def base_failed(c: Column) -> Column:
    return (c["n_words"] < FEWEST_WORDS) | (100 * c["n_repeat_words"] > MOST_REPEATED * c["n_words"])


def votes(c: Column) -> Column:
    """Array of votes in the order of RULES.

    A rule rejects beyond a threshold that is usual for web text (a symbol on ten words, three tenths of lines
    repeated, words of 3 to 10 characters, two function words, 50 words), keeps what is well clear of it, and abstains between.
    """
    n, chars, lines = c["n_words"], c["word_chars"], c["lines"]

    def rule(reject: Column, keep: Column) -> Column:
        return F.when(reject, REJECT).when(keep, KEEP).otherwise(ABSTAIN)

    return F.array(
        rule(10 * c["n_symbols"] > n, 50 * c["n_symbols"] <= n),
        rule(10 * c["n_upper"] > 3 * chars, 10 * c["n_upper"] <= chars),
        rule((n >= 30) & (c["n_function"] < 2), c["n_function"] >= 6),
        rule(10 * c["n_repeat_words"] > n, 50 * c["n_repeat_words"] <= n),
        rule(10 * lines["dup"] > 3 * lines["n"], 20 * lines["dup"] <= lines["n"]),
        rule((chars < 3 * n) | (chars > 10 * n), (chars >= 4 * n) & (chars <= 8 * n)),
        rule(10 * c["n_exclaim"] > n, 50 * c["n_exclaim"] <= n),
        rule(n < 50, n >= 100),
    )


def _sum(values: Column) -> Column:
    return F.aggregate(values, F.lit(0.0), lambda a, x: a + x)


def _log_joint(model: Column, pattern: Column, name: str) -> Column:
    """Log probability of the class (bad or good) and of the votes cast."""
    each = F.zip_with(model["rules"], pattern, lambda r, v: F.when(v == REJECT, F.log(r[name])).when(v == KEEP, F.log(1 - r[name])).otherwise(0.0))
    return F.log(model["share"] if name == "bad" else 1 - model["share"]) + _sum(each)


def fit(df: DataFrame, votes_column: str, rules: int = len(RULES), rounds: int = ROUNDS) -> dict:
    """Expectation-maximisation over the counts of vote patterns, in one expression on one row.

    It starts from the share of rejects among the votes of a pattern. Returns a value of fixed size: `share` of bad
    documents, per rule the rates at which its votes on bad and on good ones are rejects, and `path`, the log
    likelihood plus log prior before each round, which never falls. An empty table gives the priors' means. Where the
    rate on good documents would exceed that on bad ones, both are their common rate, the best one under the order.
    """
    counted = df.groupBy(col(votes_column).alias("v")).agg(F.count(F.lit(1)).cast("double").alias("n"))
    row = counted.agg(F.sort_array(F.collect_list(F.struct("v", "n"))).alias("patterns"))
    places = F.sequence(F.lit(0), F.lit(rules - 1))

    def maximise(beliefs):
        """share and rules from patterns with their probability q of being bad."""

        def cast(j, weight, vote):
            return _sum(F.transform(beliefs, lambda b: F.when(F.get(b["v"], j) == vote, weight(b)).otherwise(0.0)))

        def rates(j):
            bad, good = (lambda b: b["n"] * b["q"]), (lambda b: b["n"] * (1 - b["q"]))
            x, y = cast(j, bad, REJECT) + BAD_VOTES[0], cast(j, good, REJECT) + GOOD_VOTES[0]
            return F.struct(x.alias("x"), (x + cast(j, bad, KEEP) + BAD_VOTES[1]).alias("of_x"), y.alias("y"), (y + cast(j, good, KEEP) + GOOD_VOTES[1]).alias("of_y"))

        def ordered(r):
            wrong, common = r["x"] / r["of_x"] < r["y"] / r["of_y"], (r["x"] + r["y"]) / (r["of_x"] + r["of_y"])
            return F.struct(F.when(wrong, common).otherwise(r["x"] / r["of_x"]).alias("bad"), F.when(wrong, common).otherwise(r["y"] / r["of_y"]).alias("good"))

        found = F.transform(places, lambda j: let(rates(j), ordered))
        share = (_sum(F.transform(beliefs, lambda b: b["n"] * b["q"])) + DOCUMENTS[0]) / (_sum(F.transform(beliefs, lambda b: b["n"])) + sum(DOCUMENTS))
        return F.struct(share.alias("share"), found.alias("rules"))

    def first(p):
        rejects, keeps = F.size(F.filter(p["v"], lambda v: v == REJECT)), F.size(F.filter(p["v"], lambda v: v == KEEP))
        return F.struct(p["v"].alias("v"), p["n"].alias("n"), ((rejects + 0.5) / (rejects + keeps + 1)).alias("q"))

    def step(state):
        joint = F.transform(F.col("patterns"), lambda p: F.struct(p["v"].alias("v"), p["n"].alias("n"), _log_joint(state, p["v"], "bad").alias("x"), _log_joint(state, p["v"], "good").alias("y")))

        def next_state(js):
            prior = lambda p, c: c[0] * F.log(p) + c[1] * F.log(1 - p)
            seen = _sum(F.transform(js, lambda j: j["n"] * (F.greatest(j["x"], j["y"]) + F.log1p(F.exp(-F.abs(j["x"] - j["y"]))))))
            belief = prior(state["share"], DOCUMENTS) + _sum(F.transform(state["rules"], lambda r: prior(r["bad"], BAD_VOTES) + prior(r["good"], GOOD_VOTES)))
            beliefs = F.transform(js, lambda j: F.struct(j["v"].alias("v"), j["n"].alias("n"), (1 / (1 + F.exp(j["y"] - j["x"]))).alias("q")))
            return let(let(beliefs, maximise), lambda m: F.struct(m["share"].alias("share"), m["rules"].alias("rules"), F.array_append(state["path"], seen + belief).alias("path")))

        return let(joint, next_state)

    start = let(let(F.transform("patterns", first), maximise), lambda m: F.struct(m["share"].alias("share"), m["rules"].alias("rules"), F.array().cast("array<double>").alias("path")))
    return row.select(F.aggregate(F.sequence(F.lit(1), F.lit(rounds)), start, lambda m, _: step(m)).alias("m")).first()["m"].asDict(recursive=True)


def evidence(voted: DataFrame, counts: str, votes_column: str, text_hash: Column) -> DataFrame:
    """The votes on each distinct text (by a 64-bit hash) that passes the base."""
    h = fresh(voted, "_text")[0]
    return voted.filter(~base_failed(F.col(counts))).select(text_hash.alias(h), col(votes_column)).distinct().select(col(votes_column))


def posterior(pattern: Column, model: dict) -> Column:
    """Probability that a document with these votes is good."""
    odds = F.log(F.lit(model["share"])) - F.log(1 - F.lit(model["share"]))
    for j, r in enumerate(model["rules"]):
        bad, good = F.lit(r["bad"]), F.lit(r["good"])
        weights = {REJECT: F.log(bad) - F.log(good), ABSTAIN: F.lit(0.0), KEEP: F.log(1 - bad) - F.log(1 - good)}
        odds = odds + F.get(F.array(*[weights[v] for v in sorted(weights)]), F.get(pattern, F.lit(j)))
    return 1 / (1 + F.exp(odds))


def accuracies(model: dict) -> dict[str, float]:
    """Per rule the estimated probability that a vote it casts is right."""
    bad = model["share"]
    return {name: bad * r["bad"] + (1 - bad) * (1 - r["good"]) for name, r in zip(RULES, model["rules"], strict=True)}


def judge(df: DataFrame, text: str = "text") -> DataFrame:
    """df with columns counts, votes, base_failed, p_good and kept; where df has such a column, the new one ends in an underscore.

    Texts are read twice, once to count vote patterns and once to judge. Null and empty texts have no words and
    fail the base; repeated rows are judged alike; an empty table stays empty.
    """
    counted, c = with_counts(df, text)
    v = fresh(counted, "_votes")[0]
    voted = counted.withColumn(v, votes(F.col(c)))
    return _judged(voted, c, v, fit(evidence(voted, c, v, F.xxhash64(col(text))), v))


def _judged(voted: DataFrame, c: str, v: str, model: dict) -> DataFrame:
    counts, cast, failed, p, kept = fresh(voted, "counts", "votes", "base_failed", "p_good", "kept")
    out = voted.withColumn(failed, base_failed(F.col(c))).withColumn(p, posterior(F.col(v), model))
    return out.withColumnsRenamed({c: counts, v: cast}).withColumn(kept, ~F.col(failed) & (F.col(p) >= 0.5))


def filter_quality(df: DataFrame, text: str = "text") -> DataFrame:
    """The rows of df that judge() keeps, with df's columns, also where those clash with the names judge() adds.

    Texts are counted once: rows that pass the base are written to the checkpoint folder with their votes, and the
    verdict is taken from there. Null, empty and blank texts fail the base; of repeated rows all or none stay; an
    empty table stays empty.
    """
    counted, c = with_counts(df, text)
    v, h = fresh(counted, "_votes", "_text")
    passed = written(counted.filter(~base_failed(F.col(c))).select(*[col(x) for x in df.columns], votes(F.col(c)).alias(v), F.xxhash64(col(text)).alias(h)))
    model = fit(passed.select(h, v).distinct().select(v), v)
    return passed.filter(posterior(F.col(v), model) >= 0.5).select(*[col(x) for x in df.columns])


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """One row per document: the counts of the contract, base_failed, kept and p_good. A null text has no words."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    counted, c = with_counts(docs)
    slim = cut(counted.select("doc_id", F.xxhash64("text").alias("_text"), c).withColumn("_votes", votes(F.col(c))))
    judged = _judged(slim, c, "_votes", fit(evidence(slim, c, "_votes", F.col("_text")), "_votes"))
    n = F.col("counts")
    return judged.select(
        "doc_id", n["n_words"].alias("n_words"), n["word_chars"].alias("word_chars"), n["n_symbols"].alias("n_symbols"),
        n["lines"]["dup"].alias("n_dup_lines"), n["n_repeat_words"].alias("n_repeat_words"), "base_failed", "kept", F.round("p_good", 6).alias("p_good"),
    )
