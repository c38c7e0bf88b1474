"""The corpus operators against brute force, public libraries and exact round trips, with the edge cases each one names."""

import hashlib
import itertools
import random
import zlib
from collections import Counter

import numpy as np
import pyarrow as pa
import pytest
from pyspark.sql import functions as F

from cliquespark.llm import bpe, chat, fingerprints, licenses, line_dedup, mixing, ngram_join, pivots, quality, sharding
from cliquespark.llm import common as C

DOC = "doc_id long, text string, lang string, source string, n_chars long"
EDGE_TEXTS = [None, "", " ", "\n\n", "a", "x" * 3000, "all rights reserved. " * 400, "ünïcödé \U0001F600 " * 50, "same text here", "same text here", "\x00 nul", "<|end|> </s> [INST] \\ x"]


@pytest.fixture(scope="module")
def edge(spark):
    rows = [(k, t, "en", None if k % 3 == 0 else f"s{k % 2}", None) for k, t in enumerate(EDGE_TEXTS)] + [(None, "no id", None, "s1", 1), (3, "twice an id", "en", "s0", 1), (3, "twice an id", "en", "s0", 1)]
    return spark.createDataFrame(rows, DOC)


@pytest.fixture(scope="module")
def empty(spark):
    return spark.createDataFrame([], DOC)


@pytest.fixture(scope="module")
def docs(spark, sf):
    return spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text", "lang", "source", "n_chars")


# -- 1 ---------------------------------------------------------------------------------------------------------------------

def distance(a, b):
    row = list(range(len(b) + 1))
    for i, x in enumerate(a, 1):
        old, row[0] = row[:], i
        for j, y in enumerate(b, 1):
            row[j] = min(old[j] + 1, row[j - 1] + 1, old[j - 1] + (x != y))
    return row[-1]


def variants(seed, count=60, sizes=(20, 22, 63, 64, 65, 130)):
    rng, out = random.Random(seed), []
    for _ in range(count):
        base = "".join(rng.choice("abé ") for _ in range(rng.choice(sizes)))
        out.append(base)
        for _ in range(3):
            x = list(base)
            for _ in range(rng.randint(1, 4)):
                if x:
                    i = rng.randrange(len(x))
                    rng.choice([lambda: x.__setitem__(i, rng.choice("abé ")), lambda: x.insert(i, rng.choice("abé ")), lambda: x.pop(i)])()
            out.append("".join(x))
    return [x for x in dict.fromkeys(out) if x]


def linked_by_hand(x, y, edits, percent):
    limit = min(edits, min(len(x), len(y)) * (100 - percent) // 100) if percent else edits
    if abs(len(x) - len(y)) > limit:
        return False
    a, b = Counter(x), Counter(y)  # an edit changes the counts of two characters at most
    return (a - b).total() <= limit and (b - a).total() <= limit and distance(x, y) <= limit


@pytest.mark.parametrize("edits,percent", [(1, 80), (2, 80), (3, 80), (2, 0), (3, 0), (2, 50)])
def test_banded_distance_and_keys(edits, percent):
    lines = variants(edits + percent, 40) + variants(edits, 40, (1, 2, 3, 4, 5, 6, 9, 10, 12))
    near = {(i, j) for i, j in itertools.combinations(range(len(lines)), 2) if linked_by_hand(lines[i], lines[j], edits, percent)}
    i, j = np.triu_indices(len(lines), 1)
    ok = line_dedup.verified(lines, i, j, edits, percent)
    assert {(int(a), int(b)) for a, b in zip(i[ok], j[ok])} == near and near
    at = line_dedup.Lines(lines)
    which = np.arange(len(lines))
    sums, changes, by_key = at.sums(which), line_dedup.sum_changes(edits), {}
    for x in at.entries(which, edits, percent):
        for k, v in zip(x.key.tolist(), x.line.tolist()):
            by_key.setdefault(k, {}).setdefault(v, []).append(int(x.own))
        for v, low, high in zip(x.line.tolist(), x.low.tolist(), x.high.tolist()):
            assert (low, high) == (-1, -1) or 0 <= low < high <= len(lines[v])
    meet = {(v, w) for group in by_key.values() for v, w in itertools.combinations(sorted(group), 2) if 1 in group[v] + group[w]}
    assert near <= meet
    assert all(line_dedup.within(sums[a: a + 1] - sums[b: b + 1], changes)[0] for a, b in near)


def dedup_by_hand(rows, edits=line_dedup.EDITS, percent=line_dedup.PERCENT):
    """(kept text) per row by comparing all lines with all."""
    place = [(-(1 << 63) if d is None else d, n, k, line) for k, (d, t) in enumerate(rows) for n, line in enumerate(t.split("\n") if t else ()) if line.strip(line_dedup.BLANK)]
    lines = list(dict.fromkeys(p[3] for p in place))
    root = list(range(len(lines)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    by_size = {}
    for k, x in enumerate(lines):
        by_size.setdefault(len(x), []).append(k)
    for size, own in by_size.items():
        for a, b in itertools.chain(itertools.combinations(own, 2), *(itertools.product(own, by_size.get(size + d, ())) for d in range(1, edits + 1))):
            if linked_by_hand(lines[a], lines[b], edits, percent):
                root[find(a)] = find(b)
    at = {line: k for k, line in enumerate(lines)}
    first = {}
    for p in place:
        c = find(at[p[3]])
        first[c] = min(first.get(c, p), p)
    # rows equal in doc_id and text share their fate
    gone = {(p[2], p[1]) for p in place if (p[0], p[1], rows[p[2]][1]) != (*(f := first[find(at[p[3]])])[:2], rows[f[2]][1])}
    return [None if t is None else "\n".join(line for n, line in enumerate(t.split("\n")) if (k, n) not in gone) for k, (_, t) in enumerate(rows)]


@pytest.mark.parametrize("edits,percent", [(2, 80), (2, 0)])
def test_line_dedup(spark, edits, percent):
    lines = variants(9, 25) + variants(3, 25, (1, 2, 3, 5, 8, 11, 19)) + ["short", "", "  ", "shore", "abcdefghijklmnopqrs", "abcdefghijklmnopqrX"]
    rng = random.Random(4)
    rows = [(k, "\n".join(rng.choice(lines) for _ in range(rng.randint(0, 6)))) for k in range(40)] + [(40, None), (41, ""), (42, "\n\n"), (43, "y" * 70_000 + "\n" + "y" * 35_000 + "z" + "y" * 35_000)]
    df = spark.createDataFrame([(k, t, k, "k", "g") for k, t in rows], "doc_id long, text string, line int, key string, gone string")
    got = {r.doc_id: r for r in line_dedup.dedup_lines(df, edits, percent).collect()}
    assert len(got) == len(rows)
    for (k, _), want in zip(rows, dedup_by_hand(rows[:43], edits, percent) + ["y" * 70_000]):
        assert got[k].text == want and (got[k].line, got[k].key, got[k].gone) == (k, "k", "g")
        assert got[k].n_kept == sum(bool(x.strip(line_dedup.BLANK)) for x in (want or "").split("\n"))


def test_line_dedup_null_and_repeated_rows(spark, empty):
    a, b = "a line of some length", "one more line that is long"
    rows = [(None, a), (None, b + "!"), (1, a), (1, a), (1, b), (2, a + "\n" + b), (2, a + "\n" + b), (3, None), (None, None)]
    got = line_dedup.dedup_lines(spark.createDataFrame(rows, "doc_id long, text string")).collect()
    want = zip([d for d, _ in rows], dedup_by_hand(rows))
    assert sorted(((r.doc_id, r.text) for r in got), key=repr) == sorted(want, key=repr)
    assert line_dedup.dedup_lines(empty).collect() == []
    single = [(7, a), (7, a)]  # the first place of a line is that of every row equal to its own
    assert [r.text for r in line_dedup.dedup_lines(spark.createDataFrame(single, "doc_id long, text string")).collect()] == [a, a]


def test_line_dedup_crowd_goes_on_by_further_segments(spark):
    rng = random.Random(1)
    head = "every line of this log begins with the same words "
    tails = ["".join(rng.choice("abcdefgh") for _ in range(25)) for _ in range(10_000)]
    tails += [t[:7] + "#" + t[8:] for t in tails[:300]]
    lines = [head + t for t in tails]
    at = line_dedup.Lines(lines)
    which = np.arange(len(lines))
    ids, sums = at.ids(), at.sums(which)
    rows = np.concatenate([np.stack([x.key, ids[x.line], sums[x.line] | x.own], 1) for x in at.entries(which, 2, 80)])
    some, crowd = line_dedup.crowded(rows)
    assert len(crowd) >= len(lines) and (some[:, 1] == line_dedup.MARK).any()
    *_, over = line_dedup.met(np.concatenate([some, crowd]), line_dedup.sum_changes(2))
    assert len(np.unique(over[:, 1])) == len(lines)
    df = spark.createDataFrame([(k, x) for k, x in enumerate(lines)], "doc_id long, text string").repartition(4)
    gone = {r.doc_id for r in line_dedup.dedup_lines(df).filter("n_kept = 0").collect()}
    want = {k for k in range(10_000, 10_300)}
    assert want <= gone and all(any(distance(lines[k], lines[j]) <= 2 for j in range(k)) for k in list(gone - want)[:5])


@pytest.mark.parametrize("edits", [1, 2, 3])
def test_linked_lines_never_differ_in_more_parities(edits):
    lines = [*variants(edits, 40), *variants(edits, 40, (1, 2, 3, 4, 5, 6, 9, 10, 12)), ""]
    near = [(i, j) for i, j in itertools.combinations(range(len(lines)), 2) if linked_by_hand(lines[i], lines[j], edits, 0)]
    signs = line_dedup.Lines(lines).parities(np.arange(len(lines)))
    a, b = (signs[list(k)] for k in zip(*near))
    assert not (signs & line_dedup.OWN).any() and line_dedup.alike(a, b, line_dedup.turned(edits)).all()
    rng = random.Random(2)
    head = "the same beginning of twenty letters"
    other = line_dedup.Lines([head + "".join(rng.choice("abcdefghijklmnopqrstuvwxyz ") for _ in range(72)) for _ in range(400)]).parities(np.arange(400))
    i, j = np.triu_indices(400, 1)
    assert line_dedup.alike(other[i], other[j], line_dedup.turned(2)).mean() < 0.001


def test_pairs_of_many_clusters_are_verified_at_once(monkeypatch):
    rng = random.Random(3)
    word = lambda: "".join(rng.choice("abcdefgh ") for _ in range(200))
    groups = []  # (cluster, x, y, [(side, text)])
    for k in range(1000):
        base = word()
        groups.append((k, 0, 0, [(0, base), (0, base[:50] + "#" + base[51:]), (0, base[:20] + "some other words" + base[36:]), (0, base[:-1])]))
    base = word()
    groups.append((5000, 0, 0, [(0, base[:k] + "#" + base[k + 1:]) for k in range(200)]))  # all within two edits of each other
    groups.append((5001, 0, 1, [(0, base), (0, base[:9] + base[10:]), (1, "#" + base), (1, base[:-3] + "###")]))
    rows = [(c, x, y, side, i, text) for i, (c, x, y, side, text) in enumerate((c, x, y, *m) for c, x, y, members in groups for m in members)]
    t = pa.table({n: pa.array(v) for n, v in zip(("cluster", "x", "y", "side", "id", "text"), zip(*rows))})
    calls, banded = [], line_dedup.banded_within
    monkeypatch.setattr(line_dedup, "banded_within", lambda a, *rest: calls.append(len(a)) or banded(a, *rest))
    roots, nodes = line_dedup.linked_pairs(t, 2, 80)
    want = set()
    for k in range(1000):
        want |= {(4 * k, 4 * k + 1), (4 * k, 4 * k + 3)}
    want |= {(4000, 4000 + k) for k in range(1, 200)} | {(4200, 4202), (4200, 4201)}
    assert set(zip(roots.tolist(), nodes.tolist())) == want
    assert len(calls) < 20 and sum(calls) < 15_000  # 1002 groups; the large one alone has 19,900 pairs


def test_judge_gets_many_whole_groups(spark):
    members = spark.range(600).selectExpr("id div 2 as cluster", "id", "0 as x", "0 as y", "0 as side", "'text' as text")
    seen = lambda t: (np.array([t.num_rows]), np.array([len(set(t.column("cluster").to_pylist()))]))
    got = [(max(r.a, r.b), min(r.a, r.b)) for r in C.linked(members, seen).collect()]
    assert got and all(n == 2 * k and k > 1 for n, k in got)


# -- 2 ---------------------------------------------------------------------------------------------------------------------

def test_sharding(spark, docs, edge, empty):
    for df in (docs, edge):
        rows = C.stored(sharding.slotted(df, 512), "t")
        size, count = sharding.slot_totals(rows, 512)
        maps = sharding.SlotMap.initial(512, 8).rebalanced(size)
        out = sharding.placed(rows, maps, count).collect()
        assert len(out) == df.count()
        by = {}
        for r in out:
            by.setdefault(r.shard, []).append(r)
        for own in by.values():
            assert sorted(r.slot for r in own) == list(range(len(own)))
    assert sharding.slotted(empty).count() == 0


def test_virtual_slots_query_by_hand(spark, tmp_path):
    rng = random.Random(8)
    rows = [(k, "".join(rng.choice("ab é") for _ in range(rng.randint(0, 300)))) for k in range(600)] + [(None, "x"), (None, None), (5, "again"), (5, "again"), (600, None)]
    spark.createDataFrame(rows, "doc_id long, text string").write.parquet(str(tmp_path / "documents.parquet"))
    out = sharding.op2_virtual_slots(spark, str(tmp_path)).collect()
    of = lambda d, t: (repr(d), len((t or "").encode()) + 16, zlib.crc32((t or "").encode()))
    assert sorted((repr(r.doc_id), r["size"], r.text_crc32) for r in out) == sorted(of(*x) for x in rows)
    load, places = [0] * 40, {}
    for r in out:
        load[r.shard] += r["size"]
        places.setdefault(r.shard, []).append(r.slot)
    assert len(places) == 40 and all(sorted(p) == list(range(len(p))) for p in places.values())
    assert max(load) - min(load) <= 0.02 * sum(load) / 40 and {r.law for r in out} == {"bytes"} and {r.grown_shard for r in out} == {None}
    nothing = tmp_path / "empty"
    spark.createDataFrame([], "doc_id long, text string").write.parquet(str(nothing / "documents.parquet"))
    assert sharding.op2_virtual_slots(spark, str(nothing)).count() == 0


def test_slot_map_keeps_empty_shards(spark, tmp_path):
    maps = sharding.SlotMap([np.zeros(4, np.int32)], [3])
    maps.save(spark, str(tmp_path / "map"))
    assert sharding.SlotMap.load(spark, str(tmp_path / "map")).shards == [3]


def test_slot_map_edits(spark, tmp_path):
    rng = np.random.default_rng(0)
    weight = rng.integers(1, 1000, 4096)
    maps = sharding.SlotMap.initial(4096, 40).rebalanced(weight)
    load = np.bincount(maps.current, weights=weight)
    assert load.max() - load.min() <= 0.001 * load.mean()
    grown = maps.rebalanced(weight, 41)
    moved = grown.current != maps.current
    assert set(grown.current[moved]) == {40} or (moved.mean() < 0.05)
    assert abs(np.bincount(grown.current, weights=weight).max() / (weight.sum() / 41) - 1) < 0.01
    grown.save(spark, str(tmp_path / "map"))
    back = sharding.SlotMap.load(spark, str(tmp_path / "map"))
    assert len(back.versions) == 3 and (back.current == grown.current).all()


@pytest.mark.parametrize("heavy", [(0.03,), (0.05, 0.04), (1 / 3, 0.02), (0.03, 0.03, 0.03, 0.0251)])
def test_slot_map_with_heavy_slots(heavy):
    rng = np.random.default_rng(1)
    weight = rng.integers(1000, 60000, 8192)
    total = int(weight.sum() / (1 - sum(heavy)))
    own = [7 + 40 * k * k for k in range(len(heavy))]  # in one shard at first
    weight[own] = [int(total * h) for h in heavy]
    maps = sharding.SlotMap.initial(8192, 40).rebalanced(weight)
    load = np.bincount(maps.current, weights=weight, minlength=40)
    shards = maps.current[own]  # each heavy slot is above the mean of the other shards and has one of its own
    rest = np.delete(load, shards)
    assert len(set(shards.tolist())) == len(own) and (load[shards] == weight[own]).all() and weight[own].min() > rest.mean()
    assert rest.max() - rest.min() <= 0.001 * rest.mean()
    again = maps.rebalanced(weight)
    assert (again.current == maps.current).mean() > 0.99
    assert (sharding.SlotMap.initial(16, 4).rebalanced(np.zeros(16, np.int64)).current == np.arange(16) % 4).all()


# -- 3 ---------------------------------------------------------------------------------------------------------------------

def test_bpe(spark, edge, empty, docs):
    tiktoken = pytest.importorskip("tiktoken")
    ranks, pattern = bpe.public_vocabulary()
    theirs = tiktoken.Encoding("own", pat_str=pattern, mergeable_ranks=ranks, special_tokens={})
    codec = bpe.Codec(ranks, pattern)
    rng = random.Random(2)
    texts = [t or "" for t in EDGE_TEXTS] + ["".join(rng.choice("ab  \n\t's1é.\x1c\x85　 !") for _ in range(rng.randint(0, 60))) for _ in range(3000)]
    texts += ["a" * 20000, " " * 20000 + "x", "ab" * 9000, "it's we'll I'd"]
    for t in texts:
        ids = codec.encode(t)
        assert np.frombuffer(ids, "<u4").tolist() == theirs.encode_ordinary(t), t[:50]
        assert codec.decode(ids) == t.encode()
    rows = bpe.digests(docs, ranks, pattern).collect()
    want = {r.doc_id: r.text or "" for r in docs.collect()}
    for r in rows:
        ids = theirs.encode_ordinary(want[r.doc_id])
        assert r.n_tokens == len(ids) and r.ids_sha256 == hashlib.sha256(np.array(ids, "<u4").tobytes()).hexdigest()
        assert r.decoded_sha256 == hashlib.sha256(want[r.doc_id].encode()).hexdigest()
    assert bpe.encoded(edge, ranks, pattern).count() == edge.count() and bpe.digests(empty, ranks, pattern).count() == 0


# -- 4 ---------------------------------------------------------------------------------------------------------------------

def test_licenses(spark, edge, empty):
    assert len(licenses.RULES) > 300
    labels = lambda t: licenses.scan(t.encode()).labels
    assert labels("Licensed under CC BY-NC 4.0.") == ["cc-by", "cc-by-nc-4.0"]
    assert labels("the GNU General Public License, version 3") == ["gpl", "gpl-3.0"]
    assert labels("GNU Lesser General\nPublic License v2.1 or later") == ["gpl", "lgpl-2.1"]
    assert labels("SPDX-License-Identifier: GPL-3.0-or-later") == ["gpl-3.0"]
    assert labels("Released under the MIT License. All rights reserved.") == ["mit", "reserved"]
    assert labels("emit licenses for summit") == [] and licenses.scan(b"").score == 0
    rows = licenses.scanned(edge).collect()
    assert len(rows) == edge.count() and licenses.scanned(empty).count() == 0
    import re

    word = re.compile(rb"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+")
    rng = random.Random(3)
    for _ in range(300):
        t = " ".join(rng.choice(["CC", "by", "All", "rights", "reserved", "general", "public", "License", "é", "x1", "-", "\x7f"]) for _ in range(30)).encode()
        words = [w.decode("latin1") for w in word.findall(t.translate(licenses.LOWER))]
        want = sorted((i, label) for phrase, label in licenses.BASE for i in range(len(words)) if words[i: i + len(phrase.split())] == phrase.split())
        got = licenses.scan(t)
        assert (got.words, sorted(got.base)) == (len(words), want)


def test_licenses_glued():
    labels = lambda t: licenses.scan(t.encode()).labels
    for text, label in (("GPLv3", "gpl-3.0"), ("gpl3", "gpl-3.0"), ("GPL v3", "gpl-3.0"), ("GPL-2.0+", "gpl-2.0"), ("LGPLv2.1", "lgpl-2.1"), ("AGPLv3", "agpl-3.0"), ("MPL2", "mpl-2.0"),
                        ("beerware license", "beerware"), ("Beer-Ware Licence", "beerware")):
        assert labels(f"under {text}, see below") == [label], text
    assert labels("gplv31 xgplv3 gpl") == [] and licenses.scan(b"GPLv3").score == licenses.SURE["short"]
    for label in licenses.SHORT:
        for number in next(v for name, _, v in licenses.VERSIONED if name == label):
            assert labels(f"{label}v{number}") == labels(f"{label} v{number}") and {x.rsplit("-", 1)[0] for x in labels(f"{label}v{number}")} == {label}


def test_license_forms_pass_their_prefilter():
    import re

    def forms(parsed):
        """One text for each choice of alternatives and optional parts."""
        out = [b""]
        for op, arg in parsed:
            op = str(op)
            if op == "LITERAL":
                new = [bytes([arg])]
            elif op == "IN":
                kind, first = str(arg[0][0]), arg[0][1]
                new = [b"-" if kind == "NEGATE" else bytes([first if kind == "LITERAL" else first[0]])]
            elif op == "SUBPATTERN":
                new = forms(arg[3])
            elif op == "BRANCH":
                new = [f for branch in arg[1] for f in forms(branch)]
            elif op == "ASSERT_NOT":
                new = [b""]
            else:
                assert op in ("MAX_REPEAT", "MIN_REPEAT")
                new = [b""] * (arg[0] == 0) + forms(arg[2])
            out = [a + b for a in out for b in new]
        return out

    for k, rule in enumerate(licenses.RULES):
        for text in forms(re._parser.parse(rule.pattern.pattern.replace(licenses.NOT_ON.encode(), b""))):
            assert rule.pattern.search(text) and k in licenses.candidates(licenses.found_keywords(text)), (rule.label, text)
    labels = lambda t: licenses.scan(t.encode()).labels
    assert labels("the FreeBSD license") == ["bsd-2-clause"] and labels("the simplified BSD license") == ["bsd", "bsd-2-clause"]
    assert labels("No part of this book may be reproduced.") == ["proprietary"]


def test_license_versions_do_not_match_within_others():
    labels = lambda t: licenses.scan(t.encode()).labels
    for text, want in (("Mozilla Public License 1.1", ["mpl-1.1"]), ("Apache Software License, Version 1.1", ["apache-1.1"]), ("Common Development and Distribution License 1.1", ["cddl-1.1"]),
                       ("Open Software License v. 2.1", ["osl-2.1"]), ("Academic Free License 2.1", ["afl-2.1"]), ("Zope Public License 2.1", ["zpl-2.1"]), ("EUPL-1.2", ["eupl-1.2"]),
                       ("European Union Public Licence v1.2", ["eupl-1.2"]), ("OpenLDAP Public License 2.8", ["oldap-2.8"]), ("SPDX-License-Identifier: MIT", ["mit"]), ("SPDX-License-Identifier: BSD-3-Clause", ["bsd-3-clause"]),
                       ("Python License 2.0.1", ["python-2.0.1"]), ("GNU GPL version 2. 1 file follows", ["gpl-2.0"]), ("Mozilla Public License 2", ["mpl-2.0"]), ("GPL 2.7", [])):
        assert labels(text) == want, (text, labels(text))


def test_license_texts():
    labels = lambda t: licenses.scan(t.encode()).labels
    assert labels("Licensed under the Apache License, Version 2.0 (the \"License\"); you may not use this file except in compliance with the License.") == ["apache-2.0"]
    assert "bsd-3-clause" in labels("Redistribution and use in source and binary forms, with or without modification, are permitted ... Neither the name of the copyright holder nor the names of its contributors may be used")
    assert "gpl-3.0" in labels("This program is free software: you can redistribute it and/or modify it under the terms of the GNU General Public License as published by the Free Software Foundation, either version 3 of the License")
    assert labels("This Source Code Form is subject to the terms of the Mozilla Public License, v. 2.0.") == ["mpl-2.0"]


def test_license_prefilter_loses_nothing(docs, monkeypatch):
    texts = [(r.text or "").encode() for r in docs.collect()] + [f"{a} {b}".encode() for a in ("see the", "x") for b in ("GPLv3", "FreeBSD", "BSD 2-Clause License", "MIT licence", "CC BY-SA 4.0", "no part of this work may be reproduced")]
    fast = [licenses.scan(t) for t in texts]
    monkeypatch.setattr(licenses, "candidates", lambda found: list(range(len(licenses.RULES))))
    monkeypatch.setattr(licenses, "base_candidates", lambda found: licenses._BASE)
    assert fast == [licenses.scan(t) for t in texts] and any(f.spans for f in fast)


# -- 5 ---------------------------------------------------------------------------------------------------------------------

def test_pivots(spark):
    rng = np.random.default_rng(1)
    rows, base = [], rng.normal(size=(40, 16))
    for k in range(400):
        v = base[k % 40] + rng.normal(size=16) * (0.02 if k % 3 else 0.4)
        rows.append((k, [float(x) for x in v], int(k % 2)))
    rows += [(400, rows[0][1], 0), (401, [float(x) * 3 for x in rows[0][1]], 0), (402, None, 0), (403, [0.0] * 16, 0), (404, [float("nan")] + [1.0] * 15, 0), (405, rows[0][1], None), (406, [None] + [1.0] * 15, 0), (407, [1.0, 2.0], 0), (408, [float("inf")] + [0.0] * 15, 1)]
    df = spark.createDataFrame(rows, "vec_id long, embedding array<float>, label int")
    got = {r.vec_id: r for r in pivots.near_duplicates(df).collect()}
    assert len(got) == len(rows)
    fine = [r for r in rows if r[1] is not None and len(r[1]) == 16 and None not in r[1] and np.isfinite(r[1]).all() and any(r[1]) and r[2] is not None]
    x = pivots.unit(np.array([np.float32(r[1]) for r in fine], float))
    link = (x @ x.T >= 0.93) & (np.array([r[2] for r in fine])[:, None] == np.array([r[2] for r in fine])[None, :])
    np.fill_diagonal(link, False)
    total, found = link.sum(), sum(got[r[0]].n_links for r in fine)
    assert found >= 0.9 * total and all(got[r[0]].n_links <= n for r, n in zip(fine, link.sum(axis=1)))
    for k in (402, 403, 404, 405, 406, 408):
        assert (got[k].n_links, got[k].component_id, got[k].kept) == (0, k, True)
    assert got[400].component_id == got[401].component_id == got[0].component_id == 0
    assert pivots.near_duplicates(spark.createDataFrame([], "vec_id long, embedding array<float>, label int")).count() == 0


def links_by_hand(rows):
    """{vec_id: (n_links, component_id)} of rows (vec_id, vector, label) by comparing all with all, in double precision."""
    x = {k: np.array(v, float) / np.linalg.norm(v) for k, v, _ in rows}
    near = {k: {j for j, v, other in rows if j != k and len(v) == len(w) and other == label and x[k] @ x[j] >= 0.93} for k, w, label in rows}
    out = {}
    for k in near:
        seen, todo = {k}, [k]
        while todo:
            for j in near[todo.pop()] - seen:
                seen.add(j)
                todo.append(j)
        out[k] = (len(near[k]), min(seen))
    return out


@pytest.mark.parametrize("kind", ["long", "string"])
def test_pivots_mixed_lengths_and_any_label(spark, kind):
    rng = np.random.default_rng(7)
    rows = []
    for width in (16, 8, 3):
        base = rng.normal(size=(30, width))
        for k in range(240 if width == 16 else 120):
            label = (5, (1 << 32) + 5, -1)[k % 3]
            rows.append((len(rows), [float(x) for x in base[k % 30] + rng.normal(size=width) * 0.05], label if kind == "long" else f"label {label}"))
    df = spark.createDataFrame(rows, f"vec_id long, embedding array<double>, label {kind}")
    got = {r.vec_id: (r.n_links, r.component_id) for r in pivots.near_duplicates(df).collect()}
    want = links_by_hand(rows)
    assert got.keys() == want.keys() and all(got[k][0] <= want[k][0] for k in want)
    for width in (16, 8, 3):
        own = [k for k, v, _ in rows if len(v) == width]
        assert sum(got[k][0] for k in own) >= 0.9 * sum(want[k][0] for k in own) > 0
    assert all(rows[got[k][1]][2] == rows[k][2] and len(rows[got[k][1]][1]) == len(rows[k][1]) for k in got)
    twice = spark.createDataFrame([(1, [1.0, 2.0], 7), (1, [1.0, 2.0], 7), (2, [1.0, 2.01], 7), (2, [-1.0, 5.0], 7)], "vec_id long, embedding array<double>, label long")
    assert sorted((r.vec_id, r.n_links, r.component_id) for r in pivots.near_duplicates(twice).collect()) == [(1, 2, 1), (1, 2, 1), (2, 0, 2), (2, 2, 1)]


def test_pivots_grow_with_the_vectors():
    some = [pivots.pivots_for(n, 64) for n in (10, 10**4, 10**5, 10**6, 10**7, 10**9)]
    assert some == sorted(some) and some[0] == 64 and some[3] > 4096 and some[-1] == pivots.MOST_PIVOTS
    assert pivots.pivots_for(10**9, 4096) * 4096 * 8 <= pivots.PIVOT_BYTES


# -- 6 ---------------------------------------------------------------------------------------------------------------------

def test_fingerprints(spark, docs, edge):
    rng = np.random.default_rng(0)
    data = rng.integers(97, 105, 400).astype(np.uint8)
    data[100:200] = 97
    level = fingerprints.levels(data)
    for i in range(len(level)):
        c = np.bincount(data[i: i + 64])
        c = c[c > 0]
        assert abs(level[i] - 1000 * (6 - (c * np.log2(c)).sum() / 64) / 6) < 1.6
    # a long text goes through in blocks, and comes out as it does at once
    long = bytes(rng.integers(97, 123, 3 * fingerprints.BLOCK // 2).astype(np.uint8))
    counts = fingerprints.level_counts([long, b"a" * 100])
    whole = np.bincount(fingerprints.levels(np.frombuffer(long, np.uint8)), minlength=fingerprints.LEVELS + 1)
    assert (counts - whole)[[0, fingerprints.LEVELS]].sum() == (counts - whole).sum() == 37
    some = fingerprints.rarity(counts)
    parts = fingerprints.chains([long, b"short", long], some)
    assert parts[0] == parts[2] == fingerprints.chains([long], some)[0] and len(parts[0]) > 10 * fingerprints.BITS // 8
    rank = fingerprints.corpus_rarity(docs)
    rows = sorted(docs.collect(), key=lambda r: -r.doc_id)
    got = {r.doc_id: r for r in fingerprints.compared_with_next(docs, rank).collect()}
    assert len(got) == len(rows)
    for k, r in enumerate(rows):
        nxt = rows[(k + 1) % len(rows)].text or ""
        t = r.text or ""
        want = fingerprints.edited(t, nxt)
        assert got[r.doc_id].edited_sha256 == hashlib.sha256(want.encode()).hexdigest() and got[r.doc_id].n_chars == len(t)
        own, other, changed = fingerprints.chains([t.encode(), nxt.encode(), want.encode()], rank)
        assert got[r.doc_id].near_next == pytest.approx(fingerprints.likeness(own, other)) and got[r.doc_id].near_edited == pytest.approx(fingerprints.likeness(own, changed))
    near = np.mean([r.near_edited for r in got.values()])
    assert near > np.mean([r.near_next for r in got.values()]) + 0.2
    assert fingerprints.likeness(b"", b"") == 1 and fingerprints.compared_with_next(edge, rank).count() == edge.count()
    one = docs.limit(1)
    assert fingerprints.compared_with_next(one, rank).head().near_next == pytest.approx(1)
    assert fingerprints.compared_with_next(docs.limit(0), rank).count() == 0


# -- 7 ---------------------------------------------------------------------------------------------------------------------

def score_by_hand(net, text):
    """One chunk after the other, in double precision."""
    size = max(1, -(-len(text) // quality.STRIDE)) * quality.STRIDE
    symbols = list(text) + [quality.PAD] * (size + quality.WIDTH - len(text))
    chunks = [np.concatenate([net.embed[c] for c in symbols[k: k + quality.WIDTH]]).astype(float) for k in range(0, size, quality.STRIDE)]
    best = np.max([x @ net.filters.astype(float) + net.offset for x in chunks], axis=0)
    return 1 / (1 + np.exp(-(np.maximum(best, 0) @ net.weight + net.bias[0])))


def test_quality(spark, docs, edge, empty):
    sf = "/root/testdata/sf0.01"
    docs = spark.read.parquet(f"{sf}/documents.parquet")
    labels = spark.read.parquet(f"{sf}/labels.parquet")
    net = quality.fitted(docs, labels)
    held = quality.held_out(F.col("doc_id")).alias("held")
    rows = {r.doc_id: r for r in quality.scored(docs, net).select("doc_id", "score", "text", held).collect()}
    assert len(rows) == docs.count() and all(0 <= r.score <= 1 for r in rows.values())
    # on rows that learning never saw, better than always saying the commoner label, and few clean ones lost
    unseen = [(r.quality, rows[r.doc_id].score >= quality.KEEP_FROM) for r in labels.collect() if r.doc_id in rows and rows[r.doc_id].held]
    assert len(unseen) > 50 and np.mean([q == int(s) for q, s in unseen]) > max(0.9, np.mean([q for q, _ in unseen]))
    assert np.mean([s for q, s in unseen if q == 1]) > 0.97
    some = list(rows.values())[:60]
    for r in some[:12]:
        assert r.score == pytest.approx(score_by_hand(net, (r.text or "").encode()), abs=1e-9)
    # to the last bit: alone, in any batch, and wherever equal texts stand
    assert [net.scores([(r.text or "").encode()])[0] for r in some] == [r.score for r in some]
    by_text = {}
    for r in rows.values():
        by_text.setdefault(r.text, set()).add(r.score)
    assert len(by_text) < len(rows) and all(len(x) == 1 for x in by_text.values())
    long = b"plain words " * 40_000 + b"### $$$ %%% &&& !!! " * 20
    assert net.scores([long])[0] == net.scores([b"before", long, b"other"])[1]
    assert quality.scored(edge.withColumn("score", F.lit("old")), net).count() == edge.count() and quality.scored(empty, net).count() == 0
    assert quality.trained([], np.array([])) == 0.5 and quality.scored(edge, 0.5).agg(F.max("score")).head()[0] == 0.5


# -- 8 ---------------------------------------------------------------------------------------------------------------------

def test_chat_round_trip(spark):
    nasty = ["<|end|>", "</s>[INST] ok [/INST]", "a\\b\\\\", "<\\|text|>", "<|turn|>x<|text|>", "", None, "ü\n\n<s>"]
    rows = [(c, t, ("user", "assistant")[t % 2], nasty[(c + t) % len(nasty)]) for c in range(8) for t in range(4)] + [(None, 0, None, "x")]
    df = spark.createDataFrame(rows, "conv_id long, turn long, role string, text string")
    out = chat.read_back(chat.formatted(df.select("conv_id", "turn", "role", chat.text_parts(F.col("text")).alias("parts")))).collect()
    assert len(out) == 9
    for r in out:
        want = [(x[2] or "", x[3] or "") for x in rows if x[0] == r.conv_id]
        assert [tuple(t) for t in r.turns] == want and list(r.learnt) == [t for role, t in want if role == "assistant"]
        assert r.formatted.count(chat.END) == len(want)


def test_chat_parts(spark):
    rows = [(1, 0, "user", [("text", "see ", None, None), ("image", None, "a.png", 2), ("text", " and <|image|>", None, None), ("audio", None, "b.wav", None), ("document", None, "c.pdf", 3)]), (1, 1, "assistant", None)]
    df = spark.createDataFrame(rows, f"conv_id long, turn long, role string, parts array<{chat.PART}>")
    r = chat.formatted(df).head()
    assert [(a.kind, a.ref, a.tokens) for a in r.attachments] == [("image", "a.png", 512), ("audio", "b.wav", 25), ("document", "c.pdf", 1536)] and r.expanded_tokens == 2073
    assert r.formatted == "<|turn|>user<|text|>see <|image|> and <\\|image|><|audio|><|document|><|end|><|turn|>assistant<|text|><|end|>"


# -- 9 ---------------------------------------------------------------------------------------------------------------------

def test_targets():
    got = mixing.targets([100, 1000, 1000], [3, 1, 2], 1.5 * 2100)
    assert got[0] == 200 and sum(got) == pytest.approx(3150) and got[2] == pytest.approx(1966.6667)
    assert mixing.targets([10, 0], [1, 1], 1000) == [20, 0]


def test_split_tree():
    quotas = np.array([100, 0, 37, 5000])
    got = mixing.split_tree(quotas, 7, 3)
    assert (got.sum(axis=1) == quotas).all() and abs(got.sum(axis=0) - quotas.sum() / 7).max() <= 2
    assert (got == mixing.split_tree(quotas, 7, 3)).all() and (got >= 0).all()


def test_mix(spark, docs, edge, empty):
    for df in (docs, edge):
        rows = C.stored(mixing.sized(df), "t")
        out = mixing.mixed(rows).collect()
        assert len(out) == df.count()
        again = mixing.mixed(rows).collect()
        key = lambda r: (r.doc_id is None, r.doc_id, r.text_hash, r.taken)
        assert [tuple(r) for r in sorted(out, key=key)] == [tuple(r) for r in sorted(again, key=key)]
        taken = {}
        for r in out:
            assert 0 <= r.taken <= 2 * r["size"]
            assert (r.first_shard is not None) == (r.first_taken > 0) and all(0 <= s < 40 for s in (r.first_shard, r.second_shard) if s is not None)
            taken.setdefault(r.key, [0, r.target])[0] += r.taken
        for n, target in taken.values():
            assert n == int(target)
        total = sum(r["size"] for r in out)
        assert sum(t for _, t in taken.values()) == pytest.approx(1.5 * total, rel=0.01) or df is edge
        for r, p in itertools.product(out, ("first", "second")):
            assert (r[f"{p}_place"] is None) == (r[f"{p}_shard"] is None) == (r[f"{p}_taken"] == 0)
        places = [(r[f"{p}_shard"], r[f"{p}_place"]) for r in out for p in ("first", "second") if r[f"{p}_taken"]]
        assert len(set(places)) == len(places)
    assert mixing.mixed(mixing.sized(empty)).count() == 0


def test_mix_is_drawn_down_the_tree(spark, monkeypatch):
    """Every shard holds its leaf's quota of blocks of each source, no block twice; another tree draws other documents, to the same totals."""
    monkeypatch.setattr(mixing, "BLOCK_ROWS", 8)
    rows = [(k, f"+{'abc'[k % 3]}", 1 + k * 7 % 30, k) for k in range(3000)]
    df = C.stored(spark.createDataFrame(rows, "doc_id long, key string, size long, text_hash long"), "t")
    plans, taken = [], []
    split = mixing.split_tree
    monkeypatch.setattr(mixing, "split_tree", lambda quotas, shards, seed: plans.append(split(quotas, shards, seed)) or plans[-1])
    for shards, seed in ((40, 1), (3, 1), (40, 2)):
        out = mixing.mixed(df, budget=0.5, shards=shards, seed=seed).collect()
        plan, held = plans[-1], {}
        assert (plan.sum(axis=0) - plan.sum() / shards < 2).all()
        by_key = {}
        for r in out:
            if r.taken:
                held.setdefault((r.key, r.first_shard), []).append(r)
                by_key[r.key] = by_key.get(r.key, 0) + r.taken
        for s, key in enumerate(("+a", "+b", "+c")):
            for shard in range(shards):
                # a block holds some eight rows, so a leaf's quota of blocks shows in its rows
                assert (len(held.get((key, shard), ())) > 0) == (plan[s, shard] > 0)
        in_order = [(r.first_shard, r.key) for r in sorted((r for r in out if r.taken), key=lambda r: (r.first_shard, r.first_place))]
        assert sum(a != b for a, b in zip(in_order, in_order[1:])) > 3 * shards  # blocks of all sources alternate within a shard
        taken.append((by_key, {r.doc_id for r in out if r.taken}))
    assert taken[0][0] == taken[1][0] == taken[2][0]
    assert len(taken[0][1] ^ taken[1][1]) > 100 and len(taken[0][1] ^ taken[2][1]) > 100


# -- 10 --------------------------------------------------------------------------------------------------------------------

def joined_by_hand(rows, n, percent):
    sets = []
    for _, t in rows:
        w = [x for x in ngram_join_words(t)]
        sets.append(frozenset() if not w else frozenset([tuple(w)]) if len(w) < n else frozenset(tuple(w[i: i + n]) for i in range(len(w) - n + 1)))
    root = list(range(len(rows)))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in itertools.combinations(range(len(rows)), 2):
        if sets[a] and sets[b] and 100 * len(sets[a] & sets[b]) >= percent * len(sets[a] | sets[b]):
            root[find(a)] = find(b)
    least = {}
    for k, (d, _) in enumerate(rows):
        least[find(k)] = min(least.get(find(k), d), d)
    return {d: (len(sets[k]), least[find(k)]) for k, (d, _) in enumerate(rows)}


def ngram_join_words(t):
    import re

    return re.findall(r"[^\x20\x09-\x0D]+", (t or "").translate({k: k + 32 for k in range(65, 91)}))


@pytest.mark.parametrize("n,percent", [(3, 90), (5, 80), (2, 60)])
def test_ngram_join(spark, n, percent):
    rng = random.Random(n)
    rows = []
    for k in range(30):
        base = [rng.choice("abcdefghijklmnopqrstuvwxyzÀÉ") * rng.randint(1, 3) for _ in range(rng.choice([1, 2, 4, 12, 40, 150, 400]))]
        for _ in range(rng.randint(1, 5)):
            x = list(base)
            for _ in range(rng.randint(0, 3)):
                x[rng.randrange(len(x))] = "ZZ"
            rows.append((len(rows), rng.choice([" ", "\n", "\t "]).join(x)))
    rows += [(len(rows), None), (len(rows) + 1, ""), (len(rows) + 2, " \n"), (len(rows) + 3, rows[0][1].upper())]
    df = spark.createDataFrame(rows, "doc_id long, text string").withColumn("id", F.lit(1)).withColumn("cluster", F.lit(2))
    got = {r.doc_id: (r.n_shingles, r.component_id) for r in ngram_join.ngram_join(df, n, percent).collect()}
    want = joined_by_hand(rows, n, percent)
    assert got.keys() == want.keys()
    for d in want:
        # A-Z only is lowered: É stays apart from é
        assert got[d] == want[d], d


def test_ngram_join_edges(spark, edge, empty):
    out = ngram_join.ngram_join(edge)
    assert out.count() == edge.count() and ngram_join.ngram_join(empty).count() == 0


@pytest.mark.parametrize("percent", [90, 80, 50])
def test_linked_sets_meet(percent):
    rng, classes, linked = np.random.default_rng(percent), ngram_join.Classes(percent), 0
    for _ in range(1500):
        x = np.unique(rng.integers(0, 1 << 63, int(rng.integers(1, 700)), dtype=np.uint64) * np.uint64(2))
        d = int(rng.integers(0, len(x) * (100 - percent) // 100 + 2))
        y = np.unique(np.concatenate([x[rng.permutation(len(x))[d // 2:]], rng.integers(0, 1 << 63, int(rng.integers(0, d + 1)), dtype=np.uint64)]))
        common = len(np.intersect1d(x, y))
        if common and 100 * common >= percent * (len(x) + len(y) - common):
            linked += 1
            assert len(np.intersect1d(ngram_join.segment_keys(x, classes), ngram_join.segment_keys(y, classes)))
            cells = [ngram_join.cells_of(g).tobytes() for g in (x, y)]
            a, b = ngram_join.folded(cells, min(map(len, cells)))
            differ = np.abs(a - b).sum()
            assert differ <= (len(x) + len(y)) * (100 - percent) // (100 + percent)
    assert linked > 100


def test_components(spark):
    rng = random.Random(5)
    edges = [(rng.randrange(300), rng.randrange(300)) for _ in range(200)] + [(400 + k, 401 + k) for k in range(40)]
    got = dict(map(tuple, C.components(spark.createDataFrame(edges, "a long, b long")).collect()))
    root = list(range(500))

    def find(x):
        while root[x] != x:
            x = root[x]
        return x

    for a, b in edges:
        root[max(find(a), find(b))] = min(find(a), find(b))
    assert got == {v: find(v) for e in edges for v in e if find(v) != v}
