import base64
import hashlib
import math
import re
import zlib
from collections import Counter

import duckdb
import numpy as np
import pandas as pd
from pairwalk import _tokenizer_assets
import pyarrow as pa
import pytest
import tiktoken

from pairwalk.llm import additive_quant, bag_minhash, byte_bpe, fingerprints, licenses, mixing, secret_scan, sharding, suffix_dedup, textnum, toxicity

WORDS = [f"w{i}" for i in range(400)]
SCHEMA = "doc_id bigint, text string, lang string, source string, n_chars bigint, node string, mix_size string, family string, row string, whole string, kept_node string"


def prose(rng, n):
    return " ".join(rng.choice(WORDS, n))


def texts():
    rng = np.random.default_rng(4)
    base = prose(rng, 300)
    words = base.split(" ")
    near = " ".join([*words[:150], "changed", *words[151:]])
    out = [None, "", base, base, near, "one two", "one two", "a", prose(rng, 20), base[:700] + prose(rng, 100), "é" * 500 + "tail", "abcde " * 300, 'x = 1\ntoken = "' + "0af3" * 10 + '" and password: hunter22abc AKIA' + "B7" * 9]
    out += ["Licensed under the Apache License, Version 2.0.\n" + prose(rng, 30), prose(rng, 40000)]
    out += [prose(rng, int(n)) for n in rng.integers(1, 200, 40)]
    return out


@pytest.fixture(scope="module")
def rows():
    out = [(i, t, "en", None if i % 9 == 0 else f"s{i % 3}") for i, t in enumerate(texts())]
    out += [(None, "no id " * 100, None, "s1"), (None, "no id " * 100, None, "s1"), out[20], out[20], (out[21][0], "another text of the same id", "en", "s0")]
    return out


def frame(spark, rows):
    return spark.createDataFrame([(i, t, lang, s, None if t is None else len(t), *["clash"] * 6) for i, t, lang, s in rows], SCHEMA)


@pytest.fixture(scope="module")
def docs(spark, rows):
    return frame(spark, rows)


@pytest.fixture(scope="module")
def none(spark):
    return spark.createDataFrame([], SCHEMA)


def by_id(df):
    out = {}
    for r in df.collect():
        out.setdefault(r.doc_id, []).append(r)
    return out


def in_sql(sql, **tables):
    con = duckdb.connect()
    for name, df in tables.items():
        con.register(name, df.toArrow())
    return con.execute(sql).df()


def test_words_and_shingles_in_blocks(monkeypatch):
    rng = np.random.default_rng(0)
    ts = ["", "A b", prose(rng, 3000), "x" * 100_000, "É é,foo_bar 12"]
    raw = np.frombuffer("".join(ts).encode(), np.uint8)
    off = np.r_[0, np.cumsum([len(t.encode()) for t in ts])]
    whole = textnum.words(raw, off)
    expected = [re.findall(rb"[0-9a-z_\x80-\xff]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), t.encode())) for t in ts]
    assert np.bincount(whole[0], minlength=len(ts)).tolist() == [len(e) for e in expected]
    names = {}
    assert all(names.setdefault(w, h) == h for w, h in zip([w for e in expected for w in e], whole[1].tolist(), strict=True)) and len(set(names.values())) == len(names)
    docs, shingles = textnum.shingles(whole[0], whole[1])
    assert np.bincount(docs, minlength=len(ts)).tolist() == [len(e) - 4 if len(e) >= 5 else int(len(e) > 0) for e in expected]


@pytest.mark.parametrize("hot", [fingerprints.HOT, 1])
def test_fingerprints(spark, monkeypatch, docs, none, rows, hot):
    if hot == 1:  # families of many rows are split by id and text
        whole = fingerprints.in_families
        monkeypatch.setattr(fingerprints, "in_families", lambda df: whole(df, 1))
    got = fingerprints.fingerprint_documents(docs, 0.05, 0.4).toPandas()
    assert len(got) == len(rows)
    want = in_sql(fingerprints.oracle(0.05, 0.4), documents=docs)
    key = ["doc_id", "n_chars", "edited_sha256"]
    a, b = (x.sort_values(key).reset_index(drop=True)[want.columns] for x in (got, want))
    pd.testing.assert_frame_equal(a, b, check_dtype=False)
    f = {r.doc_id: r for r in got.itertuples()}
    assert f[2].fingerprint == f[3].fingerprint and f[0].fingerprint == f[1].fingerprint and f[2].near_next == 1.0
    if hot > 1:
        assert fingerprints.fingerprint_documents(none).count() == 0
        one = fingerprints.fingerprint_documents(docs.filter("doc_id = 2")).collect()[0]
        assert one.near_next == 1.0 and one.edited_sha256 == hashlib.sha256((one_text := texts()[2])[: len(one_text) - len(one_text) // 2].encode() + one_text[: len(one_text) // 2].encode()).hexdigest()
        with pytest.raises(ValueError, match="band"):
            fingerprints.fingerprint_documents(docs, 0.05, 0.4, most_terms=1)


def test_half_a_text_stays_near(spark):
    found = fingerprints.fingerprint_documents(spark.read.parquet("/root/testdata/sf0.01/documents.parquet"))
    assert found.filter("near_edited > near_next").count() >= 0.95 * found.count()


def test_families_follow_each_other(spark):
    ids = sorted({-(1 << 50), -5, 0, 1, 255, 1 << 20, (1 << 20) + 1, 1 << 40, (1 << 55) - 1})
    df = spark.createDataFrame([(i, 0) for i in ids], "fam bigint, within bigint")
    assert {r.fam: r.next_fam for r in fingerprints.successors(df).collect()} == dict(zip(ids, [*ids[1:], ids[0]], strict=True))


def brute_removal(rows):
    length = suffix_dedup.LENGTH
    bodies = [(t or "").encode() for _, t, *_ in rows]
    seen = Counter(hash(b[i : i + length]) for b in bodies for i in range(len(b) - length + 1))
    want = Counter()
    for (i, *_), b in zip(rows, bodies, strict=True):
        gone = bytearray(len(b))
        last = 0
        for at in range(len(b) - length + 1):
            if seen[hash(b[at : at + length])] > 1:
                gone[max(at, last) : at + length] = b"\1" * (at + length - max(at, last))
                last = at + length
        kept = bytes(x for x, g in zip(b, gone, strict=True) if not g)
        want[i, len(b), sum(gone), len(re.findall(b"\1+", bytes(gone))), hashlib.sha256(kept).hexdigest()] += 1
    return want


@pytest.mark.parametrize("bound", [suffix_dedup.BOUND, 0])
def test_repeated_strings(monkeypatch, docs, none, rows, bound):
    """With no room for a key's pieces, windows of keys with several are counted by hash."""
    monkeypatch.setattr(suffix_dedup, "BOUND", bound)
    want = brute_removal(rows)
    assert Counter(tuple(r) for r in suffix_dedup.repeat_report(docs).collect()) == want
    assert sum(n for (_, _, removed, *_), n in want.items() if removed) > 5
    assert suffix_dedup.repeat_report(none).count() == 0


def test_periodic_and_common_strings(spark, monkeypatch):
    """A text of 3 MiB that repeats itself, and 600 different pieces around one string, under a bound that both exceed."""
    monkeypatch.setattr(suffix_dedup, "BOUND", 100_000)
    rng = np.random.default_rng(11)
    common = prose(rng, 60)[:250]
    rows = [(0, (prose(rng, 60)[:200] + " ") * (3 * 1024 * 1024 // 201), "en", "s"), (1, "a" * 3000, "en", "s"), (2, "b" + "a" * 2000, "en", "s")]
    rows += [(10 + i, prose(rng, 30)[:120] + common + prose(rng, 30)[:120] if i % 7 else "left of it " * 15 + common + "right of it " * 15, "en", "s") for i in range(600)]
    assert Counter(tuple(r) for r in suffix_dedup.repeat_report(frame(spark, rows)).collect()) == brute_removal(rows)


def test_interval_expansion_on_small_alphabets():
    rng = np.random.default_rng(1)
    for trial in range(20):
        length = int(rng.integers(2, 9))
        parts = [bytes(rng.integers(97, 99 + trial % 2, int(rng.integers(length, 60))).astype(np.uint8)) for _ in range(6)]
        seen = Counter(p[i : i + length] for p in parts for i in range(len(p) - length + 1))
        for p, mask in zip(parts, suffix_dedup.expand(parts, length), strict=True):
            assert mask.tolist() == [seen[p[i : i + length]] > 1 for i in range(len(p) - length + 1)]


def test_sharding(docs, none, rows):
    tree = sharding.even_tree()
    got = sharding.shard_documents(docs, tree, tree.with_region((1.0,))).collect()
    assert len(got) == len(rows) and {r.law for r in got} == {"key"}
    slots = {}
    for r in got:
        slots.setdefault(r.shard, []).append(r.slot)
        assert r.grown_shard in (r.shard, 40) and 0 <= r.shard < 40
    assert all(sorted(s) == list(range(len(s))) for s in slots.values())
    want = Counter((i, len((t or "").encode()) + 16, zlib.crc32((t or "").encode())) for i, t, *_ in rows)
    assert Counter((r.doc_id, r.size, r.text_crc32) for r in got) == want
    assert sharding.shard_documents(none, tree, tree).count() == 0


def test_sharding_follows_weights_and_moves_within_subtrees(spark):
    ids = spark.range(20000).withColumnRenamed("id", "doc_id")
    light, heavy = sharding.Tree((((1.0, 1.0), (1.0,)), ((2.0,),))), sharding.Tree((((1.0, 1.0), (2.0,)), ((2.0,),)))
    a = {r.doc_id: r.s for r in ids.select("doc_id", sharding.shard_of(light).alias("s")).collect()}
    b = {r.doc_id: r.s for r in ids.select("doc_id", sharding.shard_of(heavy).alias("s")).collect()}
    n = Counter(a.values())
    assert all(abs(n[s] / 20000 - w / 5) < 0.015 for s, w in ((0, 1), (1, 1), (2, 1), (3, 2)))
    assert all(b[i] != 3 for i in a if a[i] != b[i])  # nothing moves into the region whose weight stayed


def test_licenses(docs, none, rows):
    files = licenses.documents_as_files(docs)
    got = {(r.doc_id, r.path): r for r in licenses.license_scan(files).collect()}
    apache = next(i for i, t, *_ in rows if t and t.startswith("Licensed"))
    own = next(r for (i, _), r in got.items() if i == apache)
    assert (own.license, own.origin, own.from_doc) == ("Apache-2.0", "own", apache)
    assert licenses.license_scan(files).count() == len(rows) and licenses.license_scan(licenses.documents_as_files(none)).count() == 0
    unique = docs.filter("doc_id is not null and source is not null and text is not null").dropDuplicates(["doc_id"])
    a = licenses.license_scan(licenses.documents_as_files(unique)).toPandas().sort_values("doc_id").reset_index(drop=True)
    b = in_sql(licenses.oracle(), documents=unique).sort_values("doc_id").reset_index(drop=True)[a.columns]
    pd.testing.assert_frame_equal(a, b, check_dtype=False)


def test_license_comes_from_the_nearest_directory(spark):
    text = "Released under the MIT License."
    other = "Licensed under the Apache License, Version 2.0."
    files = spark.createDataFrame([(1, "a/LICENSE", True, text), (2, "a/b/LICENSE", True, other), (3, "a/b/c/x", False, "plain"), (4, "a/y", False, None), (5, "z/y", False, "plain"), (6, None, False, "x")], "doc_id bigint, path string, is_license_file boolean, text string")
    got = {r.doc_id: (r.license, r.origin, r.from_doc) for r in licenses.license_scan(files).collect()}
    assert got[3] == ("Apache-2.0", "inherited", 2) and got[4] == ("MIT", "inherited", 1) and got[5] == got[6] == (None, "none", None)


def test_wrapped_license_notices(spark):
    mpl = "/* This Source Code Form is subject to the terms of the Mozilla Public\n * License, v. 2.0. If a copy of the MPL was not distributed with this\n * file, You can obtain one at https://mozilla.org/MPL/2.0/. */\nint x;"
    gpl = "# This program is free software: you can redistribute it and/or modify\n#\n# it under the terms of the GNU General Public License as published by\n# the Free Software Foundation\n\nimport os"
    mit = "Permission is hereby granted, free of\ncharge, to any person obtaining\na copy of this\nsoftware and associated documentation files"
    apart = "Copyright (c) 2020 Jane Doe.\nAll rights\nreserved."
    plain = "the terms of the sale\nand of this work\nare free to any person"
    files = spark.createDataFrame([(i, f"d{i}/LICENSE", True, t) for i, t in enumerate((mpl, gpl, mit, apart, plain))] + [(9, "d0/x/y", False, "plain")], "doc_id bigint, path string, is_license_file boolean, text string")
    got = {r.doc_id: (r.license, r.origin) for r in licenses.license_scan(files).collect()}
    assert [got[i][0] for i in range(5)] == ["MPL-2.0", "GPL-3.0", "MIT", "Proprietary", None] and got[9] == ("MPL-2.0", "inherited")


def test_whole_license_files(spark):
    """A wrapped licence text with other lines around it counts as a whole in a licence file; all files below take it."""
    body = licenses.TEMPLATES["MIT"][-1].split()
    text = "Copyright (c) 2020 Jane Doe\n\n" + "\n".join(" ".join(body[i : i + 9]) for i in range(0, len(body), 9)) + "\n"
    files = [(0, "p/LICENSE", True, text), (1, "q/notes", False, "nothing of the kind"), (2, "q/LICENSE", True, "see the other file")]
    files += [(10 + i, f"p/src/d{i}/x", False, "plain words" if i % 3 else None) for i in range(50)]
    got = {r.doc_id: (r.license, r.origin, r.from_doc) for r in licenses.license_scan(spark.createDataFrame(files, "doc_id bigint, path string, is_license_file boolean, text string")).collect()}
    assert got[0] == ("MIT", "own", 0) and got[1] == got[2] == (None, "none", None)
    assert all(got[10 + i] == ("MIT", "inherited", 0) for i in range(50))


def test_needed_terms_and_possible_blocks_leave_out_nothing():
    rows, idf, unknown = licenses.weights()
    needed, rng = set(licenses.needed_terms(rows, 0.6)), np.random.default_rng(18)
    vectors = {}
    for name, t, w in rows:
        vectors.setdefault(name, {})[t] = w
    for _ in range(2000):
        terms = Counter(rng.choice(list(idf), int(rng.integers(1, 25))).tolist())
        norm = math.sqrt(sum((n * idf[t]) ** 2 for t, n in terms.items()))
        best = max(sum(n * idf[t] * v.get(t, 0) for t, n in terms.items()) / norm for v in vectors.values())
        assert best < 0.6 or needed & set(terms)


def brute_classes(rows):
    sets = []
    for _, t, *_ in rows:
        w = re.findall(rb"[0-9a-z_\x80-\xff]+", re.sub(rb"[A-Z]", lambda m: m[0].lower(), (t or "").encode()))
        sets.append(Counter(tuple(w[i : i + 5]) for i in range(max(1, len(w) - 4))) if w else Counter())
    parent = list(range(len(rows)))

    def find(x):
        while parent[x] != x:
            x = parent[x]
        return x

    for i in range(len(rows)):
        for j in range(i):
            both = sum((sets[i] & sets[j]).values())
            most = sum(sets[i].values()) + sum(sets[j].values()) - both
            if (rows[i][1] or "") == (rows[j][1] or "") or most and both >= 0.8 * most:
                parent[find(i)] = find(j)
    least = {}
    for i, r in enumerate(rows):
        if r[0] is not None:
            least[find(i)] = min(least.get(find(i), r[0]), r[0])
    return Counter((r[0], least.get(find(i))) for i, r in enumerate(rows))


def test_near_duplicates(docs, none, rows):
    got = bag_minhash.near_duplicates(docs).collect()
    assert Counter((r.doc_id, r.class_id) for r in got) == brute_classes(rows)
    kept = bag_minhash.drop_near_duplicates(docs)
    assert kept.columns == docs.columns and {r.kept_node for r in kept.collect()} == {"clash"}
    expected = Counter({c for _, c in brute_classes(rows) if c is not None})
    expected[rows[21][0]] += 1  # the id with two different texts
    assert Counter(r.doc_id for r in kept.collect() if r.doc_id is not None) == expected
    assert kept.filter("doc_id is null").count() == 1
    assert bag_minhash.near_duplicates(none).count() == 0 and bag_minhash.drop_near_duplicates(none).count() == 0


def test_signatures_estimate_weighted_similarity():
    rng = np.random.default_rng(2)
    n = 400
    shingle = textnum.mix(np.arange(1, n + 1, dtype=np.uint64))
    a, b = rng.integers(0, 6, n), rng.integers(0, 6, n)
    doc, name, count = np.r_[np.zeros(n, int), np.ones(n, int)], np.r_[shingle, shingle], np.r_[a, b]
    held = count > 0
    s = bag_minhash.signatures(doc[held], name[held], count[held], 2, 4096)
    truth = np.minimum(a, b).sum() / np.maximum(a, b).sum()
    assert abs((s[0] == s[1]).mean() - truth) < 4 * math.sqrt(truth * (1 - truth) / 4096)


@pytest.mark.parametrize(("copies", "edits"), [(300, 2), (120, 3), (15, 3)])
def test_large_group_of_near_copies(spark, copies, edits):
    """With three edits copies resemble their original alone (0.86), not each other (0.73)."""
    rng = np.random.default_rng(3)
    words = prose(rng, 200).split(" ")
    rows = [(500, " ".join(words), "en", "s")]
    for i in range(copies):
        w = list(words)
        for at in rng.choice(200, edits, replace=False):
            w[at] = f"v{i}_{at}"
        rows.append((i, " ".join(w), "en", "s"))
    rows += [(1000 + i, prose(rng, 50), "en", "s") for i in range(50)]
    got = bag_minhash.near_duplicates(frame(spark, rows)).collect()
    assert Counter((r.doc_id, r.class_id) for r in got) == brute_classes(rows)


def test_pairs_within_a_boilerplate_family(spark):
    """Texts of one long form (0.78 to each other), in pairs that share a little more (0.81): buckets are large, and no leader links a pair."""
    rng = np.random.default_rng(9)
    form, rows = prose(rng, 400), []
    for i in range(60):
        shared = " ".join(f"p{i}_{j}" for j in range(9))
        rows += [(2 * i + k, f"{form} {shared} " + " ".join(f"o{i}_{k}_{j}" for j in range(48)), "en", "s") for k in range(2)]
    got = bag_minhash.near_duplicates(frame(spark, rows)).collect()
    want = brute_classes(rows)
    assert len({c for _, c in want}) == 60 and Counter((r.doc_id, r.class_id) for r in got) == want


@pytest.mark.parametrize("small", [24, 0])
def test_template_pages(spark, monkeypatch, small):
    """Pages of one template with three words filled in: fillings of the same places reach 0.86, others 0.74; no page is near all others."""
    monkeypatch.setattr(bag_minhash, "SMALL", small)
    monkeypatch.setattr(bag_minhash, "BLOCK_NODES", 64)
    rng = np.random.default_rng(12)
    words, rows = [f"t{i}" for i in range(200)], []
    places = [rng.choice(200, 3, replace=False) for _ in range(90)]
    for i in range(400):
        w = list(words)
        for k, at in enumerate(places[rng.integers(0, 90)]):
            w[at] = f"f{i}_{k}"
        rows.append((i, " ".join(w), "en", "s"))
    got = bag_minhash.near_duplicates(frame(spark, rows)).collect()
    want = brute_classes(rows)
    assert len({c for _, c in want}) < 100 and Counter((r.doc_id, r.class_id) for r in got) == want


def test_blocks_give_the_overlap_of_pairs():
    rng = np.random.default_rng(13)
    few = [f"u{i}" for i in range(6)]
    texts = [" ".join(rng.choice(few, int(n))).encode() for n in rng.integers(0, 40, 60)] + [b"", b"one two"]
    left, right = np.arange(0, 40), np.arange(25, 62)
    pairs = bag_minhash.overlap([texts[i] for i in left for _ in right], [texts[j] for _ in left for j in right], 0.3)
    assert (bag_minhash.block_links(texts, left, right, 0.3).ravel() == pairs).all() and pairs.sum() > 10


def base_spans(t):
    found = [("assign", *m.span()) for m in re.finditer(r"""(?ai:password|passwd|secret|token|api_?key)["']?\x20*[:=]\x20*["']?([A-Za-z0-9+/_.=-]+)""", t) if len(m[1]) >= 6]
    found += [("access", *m.span()) for m in re.finditer("AKIA[A-Z0-9]+", t) if len(m[0]) >= 20] + [("hex", *m.span()) for m in re.finditer("[0-9a-f]+", t) if len(m[0]) >= 24]
    return sorted(found, key=lambda x: (x[1], ("assign", "access", "hex").index(x[0])))


def test_secrets(docs, none, rows):
    got = secret_scan.scan_documents(docs).collect()
    want = Counter((i, hashlib.sha256(",".join("%s:%d:%d" % s for s in base_spans(t or "")).encode()).hexdigest()) for i, t, *_ in rows)
    assert Counter((r.doc_id, r.base_sha256) for r in got) == want and max(r.n_assign for r in got) == 2
    clean = secret_scan.redact(docs)
    assert clean.columns == docs.columns and clean.count() == len(rows)
    assert all(r.text is None or (not base_spans(r.text) and r.n_chars == len(r.text)) for r in clean.collect())
    assert secret_scan.scan_documents(none).count() == 0


def test_novel_strings():
    scan = secret_scan.scanner()
    random = base64.b64encode(hashlib.sha512(b"x").digest()).decode()[:40]
    spans = scan(f"the authorization header\nauthorization: Bearer {random} end")
    assert [s[0] for s in spans] == ["novel"]
    assert not scan("credential credential1credential1credential1 then credential1credential1credential1") and not scan("private-key " + "xq12" * 12)
    assert secret_scan.scanner()("token: token: abcdefgh") == []


def test_secrets_on_following_lines():
    key = [base64.b64encode(hashlib.sha512(bytes([i])).digest()).decode()[:64] for i in range(4)]
    block = "-----BEGIN RSA PRIVATE KEY-----\n" + "\n".join(key) + "\n-----END RSA PRIVATE KEY-----"
    text = "config\n" + block + "\nend of it"
    spans = secret_scan.scanner()(text)
    assert all(any(a <= text.index(k) and text.index(k) + len(k) <= b for _, a, b in spans) for k in key)
    assert [s[0] for s in secret_scan.scanner()(f"the api key:\n    {key[0]}\n")] == ["novel"]
    assert not secret_scan.scanner()("-----BEGIN PUBLIC KEY-----\nplain words\n-----END PUBLIC KEY-----")


def test_toxicity(spark, docs, none, rows):
    rng = np.random.default_rng(5)
    made, labels = [], []
    for i in range(400):
        insult, group = i % 4 in (0, 1), i % 4 in (0, 2)
        t = prose(rng, 30) + (" vile" if insult else "") + (" folk" if group else "")
        made.append((i, t, "en", "s"))
        labels.append((i, 0, int(insult and group)))  # only the pair is toxic
    lab = spark.createDataFrame([*labels, (None, 0, 1), (5000, 0, 1), (7, None, None)], "doc_id bigint, quality int, toxic int")
    got = by_id(toxicity.score_documents(frame(spark, made), lab))
    right = sum(got[i][0].predicted == y for i, _, y in labels)
    assert right >= 390 and all(got[i][0].held_out == (zlib.crc32(str(i).encode()) % 5 == 0) for i, *_ in labels)
    flipped = lab.selectExpr("doc_id", "quality", "CASE WHEN crc32(CAST(CAST(doc_id AS STRING) AS BINARY)) % 5 = 0 THEN 1 - toxic ELSE toxic END AS toxic")
    again = by_id(toxicity.score_documents(frame(spark, made), flipped))
    assert all(again[i][0].score == got[i][0].score for i, *_ in labels)  # held-out labels are never read
    scored = toxicity.score_documents(docs, lab).collect()
    assert len(scored) == len(rows) and all(0 <= r.score <= 1 for r in scored)
    assert all(r.score < 1e-9 for r in toxicity.score_documents(docs, lab.limit(0)).collect())
    assert toxicity.score_documents(none, lab).count() == 0 and toxicity.drop_toxic(docs, lab).columns == docs.columns


def test_machine_scores_equal_pairs_summed_one_by_one():
    rng = np.random.default_rng(19)
    texts = [prose(rng, 20) + (" vile" if i % 3 == 0 else "") + (" folk" if i % 2 else "") for i in range(120)]
    split = lambda t: toxicity.terms(np.frombuffer(t.encode(), np.uint8), np.array([0, len(t.encode())]))[1]
    machine = toxicity.fit([(int(i % 6 == 3), np.unique(split(t)).view(np.int64)) for i, t in enumerate(texts)], rounds=60, least_z=1.0)
    place = {int(h): i for i, h in enumerate(machine.hashes)}
    assert len(place) > 5
    raw = np.frombuffer("".join(texts).encode(), np.uint8)
    got = machine.score(raw, np.r_[0, np.cumsum([len(t.encode()) for t in texts])])
    for t, score in zip(texts, got, strict=True):
        held = sorted({place[int(h)] for h in split(t) if int(h) in place})
        total = machine.bias + sum(machine.weight[i] for i in held) + sum(float(machine.factor[i] @ machine.factor[j]) for a, i in enumerate(held) for j in held[a + 1 :])
        assert score == pytest.approx(1 / (1 + math.exp(-total)), abs=1e-9)


def test_planted_secrets_are_found_and_names_are_not():
    """Random strings after a sensitive word, in code and prose, against names and words in the same places."""
    rng, scan = np.random.default_rng(20), secret_scan.scanner()
    words = "get user account token session config value request index list handler parse result table client server default".split()
    alphabets = ["0123456789abcdef", "ABCDEFGHIJKLMNOPQRSTUVWXYZabcdefghijklmnopqrstuvwxyz0123456789+/"]
    shapes = ["the bearer is {}\n", "credential:\n  {}\n", "signature => {};\n", "passphrase {}\n", "// authorization for {}\n"]
    found = false = 0
    for i in range(300):
        around = lambda: " ".join(rng.choice(words, 30))
        secret = "".join(rng.choice(list(alphabets[i % 2]), int(rng.integers(24, 64))))
        name = "_".join(rng.choice(words, 4)) + str(rng.integers(0, 9))
        shape = shapes[i % len(shapes)]
        a, b = around(), around()
        text = f"{a}\n{shape.format(secret)}{b}"
        at = text.index(secret)
        found += any(s <= at and at + len(secret) <= e for _, s, e in scan(text))
        false += len(scan(f"{a}\n{shape.format(name)}{b}"))
    assert found >= 0.97 * 300 and false <= 0.2 * 300, (found, false)


def test_novel_spans_equal_the_plain_definition():
    import zstandard

    rng = np.random.default_rng(21)
    squeeze = zstandard.ZstdCompressor(level=3, dict_data=zstandard.ZstdCompressionDict(secret_scan.IDENTIFIERS, dict_type=zstandard.DICT_TYPE_RAWCONTENT), write_checksum=False, write_content_size=False).compress
    pieces = ["secret ", "token of ", "plain ", "é ", "\n", "Abc123" * 4 + " ", "api key ", "x" * 20 + "1 "]
    for _ in range(200):
        text = "".join(rng.choice(pieces, 12)) + base64.b64encode(rng.bytes(24)).decode() + "".join(rng.choice(pieces, 6))
        base, want = [(s, e) for _, s, e in base_spans(text)], []
        for m in re.finditer(secret_scan.CANDIDATE, text):
            s, e = m.span()
            near = any(c.end() <= s < c.end() + secret_scan.REACH + 1 and s + 16 <= c.end() + secret_scan.REACH + 16 for c in re.finditer(secret_scan.CONTEXT, text))
            around = (text[max(0, s - secret_scan.AROUND) : s] + "\n" + text[e : e + secret_scan.AROUND]).encode()
            added = (len(squeeze(around + m[0].encode())) - len(squeeze(around))) / (e - s)
            if near and re.search("[0-9]", m[0]) and re.search("[A-Za-z]", m[0]) and added >= secret_scan.NOVEL[secret_scan.alphabet(m[0])] and not any(a < e and s < b for a, b in base):
                want.append((s, e))
        got = [(s, e) for k, s, e in secret_scan.scanner()(text) if k == "novel"]
        assert got == want, (text, got, want)


def test_neighbours(spark):
    rng = np.random.default_rng(6)
    x = rng.normal(size=(600, 16))
    x[50:70] = x[0]  # copies: ties go to the smaller id
    rows = [(i, v.tolist()) for i, v in enumerate(x)] + [(600, None), (601, [0.0] * 16), (602, [float("nan")] * 16), (603, [None] * 16), (604, [1.0]), (None, x[1].tolist()), (5, x[5].tolist())]
    got = {}
    for r in additive_quant.nearest(spark.createDataFrame(rows, "vec_id bigint, embedding array<double>"), shortlist=200).collect():
        got.setdefault(r.query_id, []).append((r.rank, r.vec_id, r.score))
    hits = 0
    for q in range(0, 600, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        want = [i for i in np.lexsort((np.arange(600), d)) if i != q][:10]
        mine = sorted(got[q])
        hits += len({i for _, i, _ in mine} & set(want))
        assert [r for r, *_ in mine] == list(range(1, 11)) and all(s == pytest.approx(d[i], abs=1e-12) for _, i, s in mine)
    assert hits >= 0.9 * 60 and [i for _, i, _ in sorted(got[0])] == list(range(50, 60))
    again = [(i, v.tolist()) for i, v in enumerate(x[:30])] + [(0, x[7].tolist()), (3, x[0].tolist()), (900, [1.0, 2.0]), (901, [1.0, 3.0])]
    both = sorted((r.query_id, r.rank, r.vec_id, round(r.score, 9)) for r in additive_quant.nearest(spark.createDataFrame(again, "vec_id bigint, embedding array<double>"), top=2).collect())
    assert (0, 1, 3, 0.0) in both and (0, 1, 7, 0.0) in both and [b for b in both if b[0] == 900] == [(900, 1, 901, 1.0)]  # repeated ids are rows of their own, lengths spaces
    empty = spark.createDataFrame([], "vec_id bigint, embedding array<double>")
    assert additive_quant.nearest(empty).count() == 0
    few = spark.createDataFrame([(0, [1.0, 0.0]), (1, [0.0, 1.0])], "vec_id bigint, embedding array<double>")
    assert [tuple(r) for r in additive_quant.nearest(few).collect()] == [(0, 1, 1, pytest.approx(2**0.5))]


def test_blocks_of_a_component_do_not_meet_each_other(spark):
    """2000 texts of one component and 30 others share a bucket: rows dealt out grow with the texts, and all pairs between components meet once."""
    live = [(7, i, 0 if i < 2000 else i // 2) for i in range(2030)] + [(8, i, i) for i in range(3)]
    rows = bag_minhash._dealt(spark.createDataFrame(live, "band bigint, node bigint, component bigint"), spark.createDataFrame([(i, "a b") for i in range(2030)], "node bigint, text string")).collect()
    assert len(rows) < 2 * len(live)
    met = {}
    for r in rows:
        met.setdefault((r.band, r.x, r.y), ([], []))
        for side, block in enumerate((r.x, r.y)):
            if r.own == block:
                met[r.band, r.x, r.y][side].append((r.node, r.component))
    pairs = [(b, *sorted((i, j))) for (b, x, y), (left, right) in met.items() for i, c in left for j, d in right if c != d and (x != y or i < j)]
    want = {(b, i, j) for b, i, c in live for e, j, d in live if b == e and i < j and c != d}
    assert len(pairs) == len(want) and set(pairs) == want


@pytest.mark.parametrize("kind", ["far from zero", "many dimensions", "a few huge"])
def test_nearest_of_other_rows_are_exact(spark, kind):
    rng = np.random.default_rng(12)
    x = rng.normal(size=(3000, 256 if kind == "many dimensions" else 24))
    if kind == "far from zero":
        x = 1e6 + 1e-2 * x
    elif kind == "a few huge":
        x[::50] *= 1e9
        x[1::50] = x[0] / 1e9 + 1e-6 * x[1::50]
    rows = additive_quant.nearest(spark.createDataFrame(pa.table({"vec_id": np.arange(3000), "embedding": list(x)})), shortlist=20).collect()
    for q in range(0, 3000, 100):
        d = np.sqrt(((x - x[q]) ** 2).sum(1))
        want = [i for i in np.lexsort((np.arange(3000), d)) if i != q][:10]
        mine = sorted((r.rank, r.vec_id, r.score) for r in rows if r.query_id == q)
        assert [i for _, i, _ in mine] == want and [s for *_, s in mine] == [d[i] for i in want]


def test_recall_from_codes_of_many_vectors(spark):
    """50,000 vectors around 40 centres, 50 queries, and a shortlist of 0.6 percent of the rows."""
    rng = np.random.default_rng(17)
    x = rng.normal(size=(40, 32))[rng.integers(0, 40, 50_000)] + 0.5 * rng.normal(size=(50_000, 32))
    df = spark.createDataFrame(pa.table({"vec_id": np.arange(50_000), "embedding": list(x)}))
    hits, n = 0, 0
    rows = additive_quant.nearest(df, every=1000, sample=2048).collect()
    for q in range(0, 50_000, 1000):
        d = ((x - x[q]) ** 2).sum(1)
        d[q] = np.inf
        mine = {r.vec_id for r in rows if r.query_id == q}
        hits, n = hits + len(mine & set(np.argsort(d, kind="stable")[:10].tolist())), n + 10
    assert hits >= 0.9 * n


@pytest.fixture(scope="module")
def reference():
    ranks = {base64.b64decode(a): int(b) for a, b in map(bytes.split, open(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), "rb"))}
    return tiktoken.Encoding("own", pat_str=_tokenizer_assets.PATTERN, mergeable_ranks=ranks, special_tokens={})


def test_byte_bpe(docs, none, rows, reference, spark):
    path, pattern = _tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"), _tokenizer_assets.PATTERN
    got = byte_bpe.round_trip(docs, path, pattern).collect()
    want = Counter()
    for i, t, *_ in rows:
        ids = np.array(reference.encode_ordinary(t or ""), "<u4")
        want[i, len(ids), hashlib.sha256(ids.tobytes()).hexdigest(), hashlib.sha256((t or "").encode()).hexdigest()] += 1
    assert Counter(tuple(r) for r in got) == want
    both = docs.select("text", byte_bpe.encoder(spark, path, pattern)("text").alias("ids")).select("text", byte_bpe.decoder(spark, path)("ids").alias("back"))
    assert all(bytes(r.back) == (r.text or "").encode() for r in both.collect())
    assert byte_bpe.round_trip(none, path, pattern).count() == 0


def test_pieces_of_any_length(reference):
    vocabulary = byte_bpe.read_vocabulary(_tokenizer_assets.path("byte_bpe_multi_50k.tiktoken"))
    rank = {t: i for i, t in enumerate(vocabulary.tokens)}
    rng = np.random.default_rng(7)
    pieces = [bytes(rng.integers(97, 123, int(n)).astype(np.uint8)) for n in rng.integers(1, 400, 200)] + [b"a" * 3000, b"ab" * 2000, "é".encode() * 300, bytes(rng.integers(97, 123, 5000).astype(np.uint8))]
    pieces += [bytes(rng.choice(list(b"abcdes"), int(n)).astype(np.uint8)) for n in rng.integers(2, 60, 500)]
    for p, ids in zip(pieces, byte_bpe.encode_pieces(vocabulary, rank, pieces), strict=True):
        assert ids.tolist() == reference._encode_single_piece(p) and byte_bpe.decode_ids(vocabulary, ids) == p


def shares(sizes, weights, budget=1.5, most=2):
    """The sources' targets, one source after another."""
    left, open_, out = budget * sum(sizes), set(range(len(sizes))), [0.0] * len(sizes)
    while open_:
        per = left / sum(weights[i] for i in open_)
        over = {i for i in open_ if per * weights[i] > most * sizes[i]}
        for i in over or open_:
            out[i] = float(most * sizes[i]) if over else per * weights[i]
        left -= sum(out[i] for i in over)
        if not over:
            break
        open_ -= over
    return out


def nearest_sum(lengths, counts, target):
    """The least distance from ``target`` of any sum, by listing all sums."""
    sums = {0}
    for size, n in zip(lengths, counts, strict=True):
        sums = {s + k * size for s in sums for k in range(n + 1)}
    return min(abs(s - target) for s in sums)


def test_mixing(spark, docs, none, rows):
    got = mixing.mix_report(docs).collect()
    sizes = Counter()
    for _, t, _, s in rows:
        sizes[s] += len(re.findall(r"[^\x20\x09-\x0D]+", t or ""))
    order = sorted(sizes, key=lambda s: (s is None, s or ""))
    goal = dict(zip(order, shares([sizes[s] for s in order], [(3, 1, 2)[i % 3] for i in range(len(order))]), strict=True))
    assert sum(goal.values()) == pytest.approx(1.5 * sum(sizes.values())) and all(goal[s] <= 2 * sizes[s] + 1e-9 for s in order)
    assert len(got) == len(rows) and all(r.taken in (0, r.size, 2 * r.size) for r in got)
    taken = Counter()
    for r in got:
        taken[r.target, r.source_size] += r.taken
    for s in order:
        lengths = Counter(len(re.findall(r"[^\x20\x09-\x0D]+", t or "")) for _, t, _, x in rows if x == s)
        rest = goal[s] - min(goal[s] // sizes[s], 2) * sizes[s]
        assert abs(taken[goal[s], sizes[s]] - goal[s]) == pytest.approx(nearest_sum(lengths.keys(), lengths.values(), rest))
    assert Counter(tuple(r) for r in mixing.mix_report(docs.repartition(5)).collect()) == Counter(tuple(r) for r in got)
    mix = mixing.mixed(docs)
    assert mix.columns == docs.columns and {r.mix_size for r in mix.collect()} == {"clash"}
    assert sum(len(re.findall(r"[^\x20\x09-\x0D]+", r.text or "")) for r in mix.collect()) == sum(r.taken for r in got)
    assert mixing.mix_report(none).count() == 0 and mixing.mixed(none).count() == 0


def test_mixing_splits_repeated_rows(spark, monkeypatch):
    one = frame(spark, [(1, "ten " * 10, "en", "s"), (2, "two words", "en", "t"), (3, "a b c", "en", "u")])
    assert {r.doc_id: r.taken for r in mixing.mix_report(one, weights=(19.125, 2.0, 1.375)).collect()}[1] == 20  # the target is 19.125
    monkeypatch.setattr(mixing, "IN_WINDOW", 3)  # so that the cut is narrowed down by all digits
    same = frame(spark, [(1, "five words in each row", "en", "s")] * 1000)
    assert sum(r.taken for r in mixing.mix_report(same).collect()) == 7500
    assert mixing.mixed(same).count() == 1500
    many = frame(spark, [(i, "five words in each row", "en", "s") for i in range(1000)])
    assert sum(r.taken for r in mixing.mix_report(many).collect()) == 7500


def test_targets_of_many_sources(spark):
    rng = np.random.default_rng(14)
    names = sorted({f"s{i}" for i in range(300)} | {"", "~", "=", "é"})
    sizes = rng.integers(0, 1000, len(names)).tolist()
    got = mixing.source_targets(spark.createDataFrame([("=" + n, int(s)) for n, s in zip(names, sizes, strict=True)], "mix_key string, mix_total bigint"))
    want = shares(sizes, [(3, 1, 2)[i % 3] for i in range(len(names))])
    assert {r.mix_key[1:]: r.mix_target for r in got.collect()} == pytest.approx(dict(zip(names, want, strict=True)))


@pytest.mark.parametrize("bits", [mixing.BITS, 1 << 21])
def test_fitted_lengths(bits):
    rng = np.random.default_rng(8)
    for _ in range(40):
        lengths = np.unique(rng.integers(0, 500, 60))
        counts = rng.integers(1, 30, len(lengths))
        whole = int((lengths * counts).sum())
        target = float(rng.uniform(0, whole))
        take = mixing.fit_lengths(lengths, counts, target, bits)
        assert (take >= 0).all() and (take <= counts).all() and abs(target - int((take * lengths).sum())) <= (0.5 if bits == mixing.BITS else 2)
    assert mixing.fit_lengths(np.array([5]), np.array([3]), 11).tolist() == [2] and mixing.fit_lengths(np.array([10]), np.array([1]), 9.125).tolist() == [1]


def test_fitted_sums_are_the_nearest():
    rng = np.random.default_rng(15)
    for _ in range(60):
        lengths, counts = rng.choice(np.arange(1, 90), 5, replace=False), rng.integers(1, 4, 5)
        target = float(rng.uniform(0, (lengths * counts).sum()))
        take = mixing.fit_lengths(lengths, counts, target)
        assert abs(int((take * lengths).sum()) - target) == pytest.approx(nearest_sum(lengths.tolist(), counts.tolist(), target))


def test_long_documents_are_exchanged():
    assert mixing.fit_lengths(np.array([70_000, 100_000]), np.array([1, 1]), 100_000).tolist() == [0, 1]
    lengths, counts = np.array([0, 70_000, 90_000, 110_000]), np.array([2, 2, 1, 2])
    assert int((mixing.fit_lengths(lengths, counts, 250_000) * lengths).sum()) == 250_000
    rng = np.random.default_rng(16)
    lengths = np.unique(rng.integers(50_000, 200_000, 3000))
    counts = rng.integers(1, 50, len(lengths))
    target = int((lengths * counts).sum()) // 3
    take = mixing.fit_lengths(lengths, counts, target)  # too large to be searched whole
    assert (take <= counts).all() and (take >= 0).all() and abs(int((take * lengths).sum()) - target) <= 1


@pytest.mark.parametrize("few", [0, bag_minhash.FEW_LINKS])
def test_components_of_few_and_of_many_links_are_the_same(spark, few):
    rng = np.random.default_rng(5)
    links = [(int(a), int(b)) for a, b in rng.integers(0, 400, (260, 2))] + [(1000 + i, 1001 + i) for i in range(60)] + [(7, 7)]
    parent = {n: n for link in links if link[0] != link[1] for n in link}

    def top(n):
        while parent[n] != n:
            n = parent[n]
        return n

    for a, b in links:
        if a != b:
            x, y = sorted((top(a), top(b)))
            parent[y] = x
    made = spark.createDataFrame(links, "a bigint, b bigint")
    group = f"components-{few}"
    spark.sparkContext.setJobGroup(group, group)
    got = bag_minhash.components(made, few=few).collect()
    jobs = len(spark.sparkContext.statusTracker().getJobIdsForGroup(group))
    spark.sparkContext.setJobGroup("rest", "rest")
    assert sorted(map(tuple, got)) == sorted((n, top(n)) for n in parent)
    assert few == 0 or jobs <= 5  # rounds of stars take tens
    assert bag_minhash.components(made.limit(0), few=few).count() == 0
