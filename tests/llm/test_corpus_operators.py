"""Sharding, near-duplicates, top-k, licences, chat and the pipeline."""

import zlib

import duckdb
import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F

import corpus_pipeline
from joinsketch.llm import chat, components, golay, licenses, overlap, registry, sharding, simhash, topk
from joinsketch.llm.common import read


# --- sharding ---------------------------------------------------------------------------------------------------
@pytest.mark.parametrize("n", [0, 1, 7, 1000])
def test_exact_shards(spark, n):
    df = spark.createDataFrame([(None if i % 7 == 0 else 5, "x") for i in range(n)], "id bigint, _part string").repartition(5)
    rows = sharding.shuffle_to_shards(df, 8, bucket_rows=20).collect()
    assert len(rows) == n
    for j in range(8):
        assert sorted(r.slot for r in rows if r.shard == j) == list(range(n // 8 + (j < n % 8)))


@pytest.mark.parametrize("good,bad,sample", [(1000, 7000, 1000), (5, 100, 30), (50, 20, 40), (12, 12, 23), (3, 0, 2)])
def test_draws_follow_the_law(spark, good, bad, sample):
    x = spark.range(8000).select(F.expr(sharding.hypergeometric(f"{good}L", f"{bad}L", f"{sample}L", "xxhash64(id)")).alias("x")).toPandas().x
    want = np.random.default_rng(1).hypergeometric(good, bad, sample, 8000)
    assert x.min() >= max(0, sample - bad) and x.max() <= min(good, sample)
    assert abs(x.mean() - want.mean()) < 0.08 * max(want.std(), 0.01) and abs(x.std() - want.std()) < 0.06 * max(want.std(), 0.01)


@pytest.mark.parametrize("parts", [5, 64, 65, 16_000])
def test_matrix_down_the_tree(spark, parts):
    """Each partition sends all its rows, each shard gets its size, also with partitions that are missing."""
    counts = spark.range(parts).filter("id % 7 <> 3").select(F.col("id").cast("int").alias("part"), (F.col("id") % 50).alias("n"))
    total = counts.agg(F.sum("n")).first()[0]
    sizes = [total // 8 + (j < total % 8) for j in range(8)]
    rows = sharding.communication_matrix(counts, "part", "n", sizes, 3).collect()
    assert {r.part: sum(r.sent) for r in rows} == {r.part: r.n for r in counts.collect()}
    assert [sum(r.sent[j] for r in rows) for j in range(8)] == sizes
    assert all(min(r.sent) >= 0 and r.cuts[-1] == sum(r.sent) for r in rows)


def test_matrix_follows_the_law(spark):
    """What one partition of a tree of two levels sends to a shard has the mean and deviation of the law."""
    counts = spark.range(70).select(F.col("id").cast("int").alias("part"), F.lit(20).alias("n"))
    sent = np.array([[r.sent for r in sharding.communication_matrix(counts, "part", "n", [700, 400, 300], seed).collect()] for seed in range(12)]).reshape(-1, 3)
    want = np.random.default_rng(0).multivariate_hypergeometric([700, 400, 300], 20, 100_000)
    assert np.abs(sent.mean(0) - want.mean(0)).max() < 0.25 and np.abs(sent.std(0) / want.std(0) - 1).max() < 0.1


def test_clashing_names_of_shards(spark):
    rows = sharding.shuffle_to_shards(spark.createDataFrame([(1, "a"), (2, None)], "shard bigint, slot string"), 2).collect()
    assert sorted((r.shard, r.slot) for r in rows) == [(1, "a"), (2, None)] and {(r.shard_, r.slot_) for r in rows} == {(0, 0), (1, 0)}


def test_columns_of_the_shards(spark, small):
    texts = {r.doc_id: (r.text or "").encode() for r in read(spark, small, "documents").collect()}
    rows = sharding.op9_shuffle_shards(spark, small).collect()
    assert len(rows) == len(texts) and all((r.size, r.text_crc32, r.law, r.grown_shard) == (len(texts[r.doc_id]) + 1, zlib.crc32(texts[r.doc_id]), "rows", None) for r in rows)
    for j in range(8):
        assert sorted(r.slot for r in rows if r.shard == j) == list(range(len(rows) // 8 + (j < len(rows) % 8)))


def test_shuffle_is_even(spark):
    rows = sharding.shuffle_to_shards(spark.range(4000).repartition(4), 8).toPandas()
    assert abs(np.corrcoef(rows.id, rows.shard * 500 + rows.slot)[0, 1]) < 0.06


# --- fuzzy keys, links and components ---------------------------------------------------------------------------
def test_code_is_perfect():
    assert np.bincount(golay._NUMBER).tolist() == [0, 277, 0, 0, 0, 0, 1771]


@pytest.mark.parametrize("bits", [0, 1, 2, 3])
def test_keys_are_shared_within_three_bits(bits):
    rnd = np.random.default_rng(bits)
    a = rnd.integers(0, 2**63, 1500, dtype=np.uint64) * 2 + 1
    b = a.copy()
    for i in range(len(b)):
        for p in rnd.choice(64, bits, replace=False):
            b[i] ^= np.uint64(1 << int(p))
    homes = {}
    for r, k, h in zip(*golay.keys(b), strict=True):
        if h:
            homes.setdefault(r, set()).add(k)
    assert {r for r, k, _ in zip(*golay.keys(a), strict=True) if k in homes[r]} == set(range(len(a)))


def test_components(spark):
    edges = [(i, i + 1) for i in range(1, 60)] + [(100, 200), (200, 300), (300, 100), (7, 7)] + [(1000, 1000 + i) for i in range(1, 200)]
    got = {r.node: r.root for r in components.components(spark.createDataFrame(edges, "a bigint, b bigint")).collect()}
    assert all(got[i] == 1 for i in range(1, 61)) and got[300] == 100 and all(got[1000 + i] == 1000 for i in range(200))
    assert components.components(spark.createDataFrame([], "a bigint, b bigint")).count() == 0


def brute(texts):
    def fp(t):
        w = (t or "").encode().lower().split()
        if not w:
            return 0
        s = [b" ".join(w[i : i + 3]) for i in range(max(1, len(w) - 2))]
        n = [sum(xxhash.xxh64_intdigest(x, 42) >> b & 1 for x in s) for b in range(64)]
        return sum(1 << b for b in range(64) if 2 * n[b] > len(s))

    prints = [fp(t) for _, t in texts]
    group = list(range(len(texts)))
    for _ in range(len(texts)):
        before = list(group)
        for i, a in enumerate(prints):
            for j, b in enumerate(prints):
                if (a ^ b).bit_count() <= 3:
                    group[i] = min(group[i], group[j])
        if group == before:
            break
    least = {g: min((texts[i][0] for i in range(len(texts)) if group[i] == g and texts[i][0] is not None), default=None) for g in group}
    return sorted((str(t[0]), f"{p:016x}", str(least[g])) for t, p, g in zip(texts, prints, group, strict=True))


def test_simhash_groups(docs, odd):
    base = [f"w{i * 7 % 101}" for i in range(600)]
    near = [(50 + i, " ".join([*base[:i], "Changed", *base[i + 1 :]])) for i in range(25)]
    texts = odd[:6] + odd[8:] + near + [(90, "A b"), (91, "a  B"), (92, "one")]
    got = simhash.near_duplicates(docs(texts)).select("doc_id", F.lpad(F.lower(F.hex("fp")), 16, "0").alias("f"), "component_id").collect()
    assert sorted((str(r.doc_id), r.f, str(r.component_id)) for r in got) == brute(texts)
    assert simhash.near_duplicates(docs(odd).limit(0)).count() == 0


def test_hot_key_is_split(spark):
    """40,000 fingerprints with the same 46 bits share a key; they are compared in tiles and form one group."""
    low = np.random.default_rng(4).permutation(1 << 18)[:40_000]
    far = np.arange(20) * 0x1F1F1F1F1F1F1 + (1 << 60)
    fps = np.concatenate([(low.astype(np.int64) << 46) | 12345, far])
    nodes = spark.createDataFrame([(int(x),) for x in fps], "fp bigint")
    rows = spark.createDataFrame([(int(x) % 5, int(x)) for x in range(7)], "key bigint, node bigint")
    assert simhash.tiled(rows, rows).count() == 7
    roots = components.components(simhash.link(nodes, "fp", ["fp"], "fp", 3)).groupBy("root").count().collect()
    assert max(r["count"] for r in roots) == 40_000


def test_tiles_lose_no_pair(spark, monkeypatch):
    monkeypatch.setattr(simhash, "TILE", 8)
    rnd = np.random.default_rng(6)
    fps = sorted({(int(rnd.integers(1 << 9)) << 50) | (int(rnd.integers(2)) << 12) for _ in range(500)})
    edges = simhash.link(spark.createDataFrame([(x,) for x in fps], "fp bigint"), "fp", ["fp"], "fp", 3)
    got = {r.node: r.root for r in components.components(edges).collect()}
    root = {x: x for x in fps}
    for _ in fps:
        new = {x: min(root[y] for y in fps if (x ^ y).bit_count() <= 3) for x in fps}
        if new == root:
            break
        root = new
    assert {x: got.get(x, x) for x in fps} == root


def test_large_buckets_leave_as_forests():
    n = 3000
    key, node = np.zeros(n, np.int64), np.arange(n)
    a, b = simhash._links(key, node, np.zeros(n, np.uint64), np.ones(n, bool), 3)
    assert len(a) == n - 1 and set(b) == {0}


def test_dedup_stage(docs):
    base = [f"w{i * 7 % 101}" for i in range(600)]
    texts = [(1, " ".join(base)), (2, " ".join(base)), (2, " ".join(base)), (3, " ".join([*base[:9], "new", *base[10:]])), (4, "another text of its own with many other words in it"), (None, None), (7, " ")]
    df = docs(texts)
    kept = simhash.drop_near_duplicates(df)
    assert kept.columns == df.columns
    assert sorted((str(r.doc_id) for r in kept.collect())) == ["1", "4", "7"]
    assert simhash.drop_near_duplicates(df.limit(0)).count() == 0


def edited(rnd):
    """Texts and copies of them that are cut, extended or scattered with new words, on both sides of similarity 0.8."""
    fresh = iter(f"v{i}" for i in range(10**6))
    out = []
    for n in (12, 40, 150, 700):
        for share in (0.70, 0.79, 0.80, 0.82, 0.86, 0.95):
            for kind in ("cut", "more", "spread"):
                base = [f"the{rnd.integers(3)}" if rnd.random() < 0.1 else next(fresh) for _ in range(n)]
                m = round(n * share)
                other = base[:m] if kind == "cut" else [*base, *(next(fresh) for _ in range(round(n / share) - n))]
                if kind == "spread":
                    new = set(rnd.choice(n, max(1, round(n * (1 - share) / 9)), replace=False).tolist())
                    other = [next(fresh) if i in new else w for i, w in enumerate(base)]
                out += [" ".join(base) + "\nall rights are kept by us all", " ".join(other).upper() + "\nall rights are kept by us all"]
    return out


def brute_groups(texts):
    def grams(t):
        w = t.lower().split()
        return {tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))}

    sets, root = [grams(t) for t in texts], list(range(len(texts)))
    for i, a in enumerate(sets):
        for j in range(i):
            if 5 * len(a & sets[j]) >= 4 * len(a | sets[j]):
                root = [min(root[i], root[j]) if r in (root[i], root[j]) else r for r in root]
    return root


def test_dedup_finds_all_similar_pairs_and_no_others(docs):
    """Cut and extended copies of similarity 0.8 go; texts below, also with a long passage in common, stay."""
    texts = edited(np.random.default_rng(5))
    hot = [f"h{i}" for i in range(90)]
    texts += [" ".join([*hot[:i], "other", *hot[i + 1 :]]) for i in range(60)]
    root = brute_groups(texts)
    kept = sorted(r.doc_id for r in simhash.drop_near_duplicates(docs(list(enumerate(texts)))).select("doc_id").collect())
    assert 60 < len(set(root)) < len(texts) - 70
    assert kept == sorted(set(root))


def test_dedup_starts_from_fingerprints(docs, monkeypatch):
    """Every pair of texts within 3 bits is connected by the candidates, which come before any other comparison; a similar pair beyond 3 bits goes too."""
    words = [f"w{i * 7 % 401}" for i in range(800)]
    texts = [" ".join([*words[:i], "new", *words[i + 1 :]]) for i in range(0, 800, 40)] + [" ".join(words[:680]), " ".join(words), "other words " * 30]
    prints = [simhash.fingerprint(t.encode().split(), 3) for t in texts]
    near = [(i, j) for j in range(len(texts)) for i in range(j) if ((prints[i] ^ prints[j]) & (2**64 - 1)).bit_count() <= 3]
    far = ((prints[20] ^ prints[21]) & (2**64 - 1)).bit_count()
    asked, compare = [], overlap.verified
    monkeypatch.setattr(overlap, "verified", lambda pairs, nodes: (asked.append({(r.a, r.b): 0 for r in pairs.collect()}), compare(pairs, nodes))[1])
    df = docs(list(enumerate(texts))).coalesce(1)
    kept = sorted(r.doc_id for r in simhash.drop_near_duplicates(df).select("doc_id").collect())
    assert near and far > 3 and kept == [0, 22]
    root = list(range(len(texts)))
    for _ in texts:
        for a, b in asked[0]:
            root[a] = root[b] = min(root[a], root[b])
    assert all(root[i] == root[j] for i, j in near) and any(a != b for a, b in asked[0])


@pytest.mark.parametrize("m", [1, 4, 5, 9, 10, 11, 99])
def test_similar_pairs_are_possible(m):
    """Sizes and places exclude no pair that can reach the threshold, whatever lies behind the shared shingle."""
    assert all(overlap._possible(m, n, m - o, 0) for n in range(1, m + 1) for o in range(1, n + 1) if 9 * o >= 4 * (m + n))


def test_similar_pairs_meet_often_enough():
    """The keys by which sets meet, counted on random sets at and just above the threshold, are never fewer than asked for."""
    rnd = np.random.default_rng(3)
    for _ in range(3000):
        m = int(rnd.integers(1, 80))
        n = int(rnd.integers(-(-4 * m // 5), m + 1))
        both = min(n, -(-4 * (m + n) // 9))
        if 9 * both < 4 * (m + n):
            continue
        order = rnd.permutation(m + n - both) if rnd.random() < 0.7 else np.r_[np.arange(both) + m + n - 2 * both, np.arange(m + n - 2 * both)]
        x, y = np.sort(order[:m]), np.sort(np.r_[order[:both], order[m:]])
        first = lambda s: s[: len(s) - -(-4 * len(s) // 5) + 1]
        assert len(np.intersect1d(first(x), first(y))) >= overlap._least_met(m, n)
        _, i, j = np.intersect1d(first(x), first(y), return_indices=True)
        assert overlap._early(m, n, i, j).sum() >= overlap._asked(m, n)


# --- top-k ------------------------------------------------------------------------------------------------------
def test_topk_on_the_table(spark, small):
    e = read(spark, small, "embeddings").toPandas()
    x = np.floor(256 * np.array(e.embedding.tolist()).astype(float)).astype(np.int64)
    want = []
    for i in np.flatnonzero(e.vec_id % 50 == 0):
        s = x @ x[i]
        best = [j for j in np.lexsort((e.vec_id, -s)) if j != i][:5]
        want += [(e.vec_id[i], n + 1, e.vec_id[j], s[j]) for n, j in enumerate(best)]
    assert sorted(map(tuple, topk.op3_topk_search(spark, small).collect())) == sorted(want)


def test_topk_odd_vectors(spark):
    inf, nan = float("inf"), float("nan")
    rows = [(0, [1.0, 2.0]), (0, [1.0, 2.0]), (1, [1.0, 2.0]), (2, None), (3, [1.0, None]), (4, [nan, 1.0]), (5, [inf, 1.0]), (50, [3e30, 1.0]), (6, []), (7, [1.0]), (None, [1.0, 1.0])]
    got = topk.search(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>"), lambda v: v % 50 == 0).collect()
    zero = [(r.rank, r.vec_id) for r in got if r.query_id == 0]
    assert sorted(zero) == [(1, 50), (1, 50), (2, 0), (2, 0), (3, 1), (3, 1)]
    assert topk.search(spark.createDataFrame([], "vec_id bigint, embedding array<double>"), lambda v: v % 50 == 0).count() == 0


def test_bounds_hold():
    rnd = np.random.default_rng(2)
    x, q = rnd.normal(size=(50, 13)), rnd.normal(size=(3, 13))
    for s in topk.LEVELS:
        assert ((topk.statistics(x, s) @ topk.statistics(q, s).T) >= x @ q.T - 1e-9).all()


# --- licences and chat ------------------------------------------------------------------------------------------
@pytest.mark.parametrize("name", sorted(registry.ORACLES))
def test_oracles(spark, small, name):
    con = duckdb.connect()
    for t in ("documents", "conversations", "embeddings"):
        con.execute(f"CREATE VIEW {t} AS SELECT * FROM read_parquet('{small}/{t}.parquet')")
    got = registry.QUERIES[name](spark, small)
    columns = ", ".join(f'"{c}"' for c in got.columns)
    want = con.execute(f"SELECT {columns} FROM ({registry.ORACLES[name]})").fetchall()
    assert sorted(map(str, map(tuple, got.collect()))) == sorted(map(str, want))


def test_licence_inheritance(spark):
    rows = [("a/LICENSE", "Released under the MIT License."), ("a/b/x.py", "code"), ("a/b/c/y.py", "x\nLicensed under the Apache License, Version 2.0.\ny"), ("z/q.py", None), (None, ""), ("a/b/x.py", "code"), ("COPYING.txt", "")]
    got = licenses.scan_tree(spark.createDataFrame(rows, "path string, text string"), "path", "text").collect()
    by = {r.path: (r.licence, r.via) for r in got}
    assert len(got) == len(rows)
    assert by["a/LICENSE"] == ("MIT", "header") and by["a/b/x.py"] == ("MIT", "directory") and by["a/b/c/y.py"] == ("Apache-2.0", "header") and by["z/q.py"] == (None, None)
    assert licenses.scan_tree(spark.createDataFrame([], "path string, text string"), "path", "text").count() == 0


def test_licence_tags(spark):
    tagged = [("GPL-2.0-or-later", "GPL-2.0"), ("LGPL-3.0-only", "LGPL-3.0"), ("MIT", "MIT"), ("Apache-2.0", "Apache-2.0"), ("BSD-3-Clause", "BSD-3-Clause"), ("ISC", None)]
    rows = [(f"{i}/x.c", f"int x;\n/* SPDX-License-Identifier: {tag} */\n") for i, (tag, _) in enumerate(tagged)]
    got = {r.path: r.licence for r in licenses.scan_tree(spark.createDataFrame(rows, "path string, text string"), "path", "text").collect()}
    assert got == {f"{i}/x.c": name for i, (_, name) in enumerate(tagged)}


APACHE = """#!/bin/sh
#
# Licensed under the Apache License, Version 2.0 (the "License");
# you may not use this file except in compliance with the License.
# You may obtain a copy of the License at
#
#     http://www.apache.org/licenses/LICENSE-2.0
#
# Unless required by applicable law or agreed to in writing, software
# distributed under the License is distributed on an "AS IS" BASIS,
# WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.

echo hello
"""
MIT = """The software of Foo

Copyright (c) 2020 Foo

Permission is hereby granted, free of charge, to any person obtaining a copy
of this software and associated documentation files (the "Software"), to deal
in the Software without restriction, including without limitation the rights
to use, copy, modify, merge, publish, distribute, sublicense, and/or sell
copies of the Software, and to permit persons to whom the Software is
furnished to do so, subject to the following conditions:

The above copyright notice and this permission notice shall be included in all
copies or substantial portions of the Software.
"""


def gpl(version, what="program", kind=""):
    return f"""/*
 * Foo. This {what} is free software; you can redistribute it and/or
 * modify it under the terms of the GNU {kind}General Public License
 * as published by the Free Software Foundation; either version {version}
 * of the License, or (at your option) any later version.
 */
int x;
"""


def test_headers_of_several_lines_and_licence_files(spark):
    texts = {
        "Apache-2.0": APACHE, "MIT": MIT, "GPL-2.0": gpl("2"), "GPL-3.0": gpl("3"), "LGPL-2.1": gpl("2.1", "library", "Lesser "), "LGPL-3.0": gpl("3", "library", "Lesser "),
        "MPL-2.0": "// This Source Code Form is subject to the terms of the Mozilla Public\n// License, v. 2.0. If a copy of the MPL was not distributed with this\n// file, You can obtain one at http://mozilla.org/MPL/2.0/.\n",
    }
    plain = ["We talked about the licence of the driver\nand about copyright in general,\nthen went home.", "\n" * 50_000 + "licence", "-\n" * 50_000 + "x" * 100_000 + "\nlicence", "版权\n许可\ncopyright"]
    rows = [(f"{i}/COPYING", t) for i, t in enumerate([*texts.values(), *plain])] + [("1/a/b.c", "int x;")]
    got = {r.path: (r.licence, r.via) for r in licenses.scan_tree(spark.createDataFrame(rows, "path string, text string"), "path", "text").collect()}
    assert [got[f"{i}/COPYING"] for i in range(len(texts))] == [(name, "header") for name in texts]
    assert [got[f"{i + len(texts)}/COPYING"] for i in range(len(plain))] == [(None, None)] * len(plain)
    assert got["1/a/b.c"] == ("MIT", "directory")


def test_licence_versions_and_clashing_names(spark):
    rows = [("a/x.c", "This work is licensed under the GNU General Public License version 2", "v"), ("a/y.c", "This work is licensed under the GNU General Public License, version 3.", None)]
    got = {r.path: (r.licence_, r.licence) for r in licenses.scan_tree(spark.createDataFrame(rows, "path string, text string, licence string"), "path", "text").collect()}
    assert got == {"a/x.c": ("GPL-2.0", "v"), "a/y.c": ("GPL-3.0", None)}


def test_rotation(spark):
    rows = [(1, 0, "system", "be kind"), (1, 1, "ann", "hi"), (1, 2, "bob", "hello"), (1, 600, "ann", None), (2, 0, "system", "x"), (None, None, None, "y"), (1, 2, "bob", "hello")]
    got = chat.rotate(spark.createDataFrame(rows, "conv_id bigint, turn bigint, role string, text string")).collect()
    ann = sorted((r for r in got if r.conv_id == 1 and r.perspective == "ann"), key=lambda r: r.position)
    whole = "".join(r.rendered for r in ann)
    assert [r.position for r in ann] == list(range(5)) and ann[-1].stop == len(whole)
    assert [whole[r.mask_start : r.mask_stop] for r in ann if r.mask_start >= 0] == ["hi<|im_end|>", "<|im_end|>"]
    assert {r.perspective for r in got if r.conv_id == 1} == {"ann", "bob"} and not [r for r in got if r.conv_id == 2]
    assert [r.perspective for r in got if r.conv_id is None] == ["unknown"]


# --- pipeline ---------------------------------------------------------------------------------------------------
def test_pipeline(spark, small):
    docs = read(spark, small, "documents")
    names = docs.columns
    for name, stage in corpus_pipeline.STAGES[:-1]:
        docs = stage(spark, docs, small)
        assert docs.columns == names, name
    assert 0 < docs.count() < 200
    rows = corpus_pipeline.run(spark, small)
    assert rows.select("doc_id").distinct().count() == docs.count()


def test_stages_on_hard_cases(spark, docs, odd):
    df = docs(odd)
    for name, stage in corpus_pipeline.STAGES:
        assert stage(spark, df, "").count() >= 0, name
        assert stage(spark, df.limit(0), "").count() == 0, name
