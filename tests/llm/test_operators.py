"""Each operator against a brute-force version on small tables with nulls, empty and long texts, ties, repeats and clashing column names."""

import hashlib
import re
import zlib
from collections import Counter, defaultdict

import numpy as np
import pytest
import xxhash
from pyspark.sql import functions as F
from tokenizers import Tokenizer

from superstep.llm import bpe, knn, langid, licences, mixing, pii, quality, simhash, toxicity, urls
from superstep.llm.common import remainder_is
from superstep.llm.queries import RULES, vocabulary_path

WORDS = "the of and to in is that it for was stone river mill bread light cloud".split()


def prose(seed: int, n: int) -> str:
    rng = np.random.default_rng(seed)
    return " ".join(rng.choice(WORDS, n))


LONG = prose(1, 20_000)
TEXTS = [None, "", " \t\n", "a", "42 % 7", "one two", prose(2, 80), prose(2, 80), prose(2, 80) + " end", "x\n\ny\nx\n", "é" * 300, LONG, "word " * 60, "\U0001f600 <|endoftext|> tail", prose(3, 120), prose(4, 60)]


@pytest.fixture(scope="module")
def docs(spark):
    rows = [(k, t, "en" if k % 3 else "de", f"s{k % 3}" if k % 5 else None, -1.0, "x") for k, t in enumerate(TEXTS)] + [(None, "no id here", None, None, 0.0, "y"), (6, TEXTS[6], "en", "s0", 0.0, "z")]
    return spark.createDataFrame(rows, "doc_id bigint, text string, lang string, source string, size double, score string")


@pytest.fixture(scope="module")
def empty(docs):
    return docs.filter("false")


def test_bpe_matches_library(docs, empty):
    lib = Tokenizer.from_file(vocabulary_path())
    rows = {r.doc_id: r for r in bpe.encode(docs, vocabulary_path()).collect()}
    for k, t in enumerate(TEXTS):
        want = lib.encode(t or "", add_special_tokens=False).ids
        assert list(rows[k].ids) == want and rows[k].n_tokens == len(want)
    back = {r.doc_id: r.text for r in bpe.decode(bpe.encode(docs, vocabulary_path()), vocabulary_path()).collect()}
    assert all(back[k] == (t or "") for k, t in enumerate(TEXTS))
    digest = {r.doc_id: r.ids_sha256 for r in bpe.encode(docs, vocabulary_path(), digests=True).collect()}
    assert digest[3] == hashlib.sha256(",".join(map(str, lib.encode("a", add_special_tokens=False).ids)).encode()).hexdigest()
    assert bpe.encode(empty, vocabulary_path()).collect() == []


def test_bpe_odd_words():
    lib, own = Tokenizer.from_file(vocabulary_path()), bpe.ByteBpe(vocabulary_path(), cache_words=50)
    texts = ["ab" * 4000, "_" * 333, "a\x1c\x85  b  c", "ⅷ²٣ x", *("".join(chr(c) + " " for c in range(s, s + 512)) for s in range(0, 0xD000, 512))]
    assert own.encode_all(texts) == [lib.encode(t, add_special_tokens=False).ids for t in texts]


def brute_top(rows, is_query, k=5, dim=6):
    """In Python's whole numbers; scores beyond a long are given as the nearest long, after ranking."""
    whole = lambda x: int(np.floor(256 * x)) if abs(x) < 2.0**45 else int(x) * 256
    own = [(i, [whole(x) for x in v] + [0] * (dim - len(v))) for i, v in rows if i is not None and v is not None and all(x is not None and np.isfinite(x) for x in v)]
    out = Counter()
    for q, qv in {(i, tuple(v)) for i, v in own if is_query(i)}:
        found = sorted(((-sum(a * b for a, b in zip(qv, v, strict=True)), i) for i, v in own if i != q))[:k]
        out.update((q, p + 1, i, min(max(-s, -(2**63)), 2**63 - 1)) for p, (s, i) in enumerate(found))
    return out


@pytest.mark.parametrize("kw", [{}, {"pivots": 7, "group": 3, "block": 50}])
def test_knn_exact(spark, kw):
    rng = np.random.default_rng(5)
    rows = [(int(k), [float(x) for x in v]) for k, v in enumerate(rng.normal(size=(400, 6)))]
    rows += [(k, rows[0][1]) for k in range(400, 460)] + [(460, None), (461, [1.0, None]), (462, [float("nan")] * 6), (None, rows[1][1]), (463, [0.5, 0.5]), (464, []), (450, [0.0] * 6), (50, rows[50][1]), (51, rows[50][1]), (51, rows[50][1])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>").withColumn("score", F.lit(1)).withColumn("g", F.lit("x")).withColumn("dim", F.lit(2))
    got = Counter((r.query_id, r.rank, r.vec_id, r.score) for r in knn.top_k(df.filter("vec_id <> 450 OR embedding[0] <> 0"), F.col("vec_id") % 50 == 0, **kw).collect())
    want = brute_top([r for r in rows if r != (450, [0.0] * 6)], lambda i: i % 50 == 0)
    assert got == want
    zero = [(0, [0.0] * 6), *rows[1:60]]
    assert Counter((r.query_id, r.rank, r.vec_id, r.score) for r in knn.top_k(spark.createDataFrame(zero, "vec_id bigint, embedding array<double>"), F.col("vec_id") == 0, **kw).collect()) == brute_top(zero, lambda i: i == 0)
    assert knn.top_k(df.filter("false"), F.col("vec_id") % 50 == 0).collect() == [] == knn.top_k(df, F.lit(False)).collect()
    assert len(knn.top_k(df.filter("vec_id < 3"), F.col("vec_id") == 0).collect()) == 2


def test_knn_huge_components(spark):
    """Nothing is dropped, however long a vector; scores beyond a long keep their order."""
    rng = np.random.default_rng(9)
    rows = [(k, [float(x) for x in rng.normal(size=6)]) for k in range(150)]
    rows += [(150 + k, [float(x) for x in rng.normal(size=6) * size]) for k, size in enumerate([1e6, 6e5, 1e12, 1e12, 1e18, 1e18, 1e30, -1e30, 1e150, 1e200, 3e307, 2.0**53 + 2])]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    want = brute_top(rows, lambda i: i % 10 == 0 or i >= 150)
    for kw in ({}, {"pivots": 5, "group": 4, "block": 20}):
        assert Counter((r.query_id, r.rank, r.vec_id, r.score) for r in knn.top_k(df, (F.col("vec_id") % 10 == 0) | (F.col("vec_id") >= 150), **kw).collect()) == want
    four = spark.createDataFrame([(0, [1.0, 0.0]), (1, [600000.0, 1.0]), (2, [2.0, 0.0]), (3, [1.0, 5.0])], "vec_id bigint, embedding array<double>")
    assert [r.vec_id for r in knn.top_k(four, F.col("vec_id") == 0).orderBy("rank").collect()] == [1, 2, 3]


def test_knn_sends_only_what_can_matter(spark):
    """Rows in clusters: a group of queries gets a small part of them, and the result is whole."""
    rng = np.random.default_rng(3)
    centres = rng.normal(size=(40, 16))
    x = centres[rng.integers(40, size=4000)] + 0.05 * rng.normal(size=(4000, 16))
    rows = [(k, [float(c) for c in v]) for k, v in enumerate(x)]
    df = spark.createDataFrame(rows, "vec_id bigint, embedding array<double>")
    plan = knn.prepare(df, F.col("vec_id") % 50 == 0, group=8)
    assert plan.groups >= 8 and plan.pivots >= 60 and plan.kept_share() < 0.5
    got = Counter((r.query_id, r.rank, r.vec_id, r.score) for r in knn.top_k(df, F.col("vec_id") % 50 == 0, group=8).collect())
    own = np.floor(256 * x).astype(np.int64)
    want = Counter((q, p + 1, i, -s) for q in range(0, 4000, 50) for p, (s, i) in enumerate(sorted((-int(s), i) for i, s in enumerate(own @ own[q]) if i != q)[:5]))
    assert got == want


def brute_grams(text: str) -> Counter:
    joined = " " + " ".join(re.findall(r"[^\W\d_]+", text.lower())) + " "
    return Counter(joined[k : k + n] for n in (1, 2, 3) for k in range(len(joined) - n + 1) if joined[k : k + n] != " ")


def test_ngrams_and_profiles():
    text = "Ab, b1ab\nÜber  x" * 3
    codes, counts = langid.ngram_counts(text)
    assert sorted(counts.tolist()) == sorted(brute_grams(text).values())
    a, b = langid.ngram_counts(LONG), langid.ngram_counts(LONG, chunk=1000)
    assert (a[0] == b[0]).all() and (a[1] == b[1]).all()


def test_language(spark, docs, empty):
    train = spark.createDataFrame([(k, prose(k, 50), "en") for k in range(20)] + [(50 + k, "zwei drei vier fünf sechs zehn " * 5 + str(k), "de") for k in range(20)], "doc_id bigint, text string, lang string")
    model = langid.learn(train)
    got = {r.doc_id: r for r in langid.identify(docs, model).collect()}
    assert [got[k].lang_pred for k in (0, 1, 2, 4)] == ["und"] * 4 and got[6].lang_pred == "en" and 0 < got[6].score <= 1
    assert langid.learn(empty) == {} and {r.lang_pred for r in langid.identify(docs, {}).collect()} == {"und"}
    # out-of-place distance by hand
    names, place = sorted(model), {n: {c: k for k, c in enumerate(p)} for n, p in model.items()}
    codes, counts = langid.ngram_counts(TEXTS[14])
    own = langid.profile(codes, counts).tolist()
    away = {n: sum(abs(place[n][c] - k) if c in place[n] else langid.SIZE for k, c in enumerate(own)) for n in names}
    assert got[14].lang_pred == min(names, key=lambda n: away[n]) and got[14].score == pytest.approx(1 - min(away.values()) / (langid.SIZE * len(own)))


NOTICES = {
    "MIT": "MIT License\n\nCopyright (c) 2020 A. N. Other\n\nPermission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files (the \"Software\"), to deal\nin the Software without restriction, including without limitation the rights\nto use, copy, modify, merge, publish, distribute, sublicense, and/or sell\ncopies of the Software, and to permit persons to whom the Software is\nfurnished to do so, subject to the following conditions:\n\nThe above copyright notice and this permission notice shall be included in all\ncopies or substantial portions of the Software.",
    "GPL-3.0": "# This program is free software: you can redistribute it and/or modify\n# it under the terms of the GNU General Public License as published by\n# the Free Software Foundation, either version 3 of the License, or\n# (at your option) any later version.\n#\n# This program is distributed in the hope that it will be useful,\n# but WITHOUT ANY WARRANTY; without even the implied warranty of\n# MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the\n# GNU General Public License for more details.\n#\n# You should have received a copy of the GNU General Public License\n# along with this program.  If not, see <https://www.gnu.org/licenses/>.",
    "GPL-2.0": " * This program is free software; you can redistribute it and/or modify\n * it under the terms of the GNU General Public License as published by\n * the Free Software Foundation; either version 2 of the License, or\n * (at your option) any later version.\n *\n * This program is distributed in the hope that it will be useful,\n * but WITHOUT ANY WARRANTY; without even the implied warranty of\n * MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.",
    "LGPL-3.0": "This library is free software: you can redistribute it and/or modify it under the terms of the GNU Lesser General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.\nThis library is distributed in the hope that it will be useful, but WITHOUT ANY WARRANTY; without even the implied warranty of MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE. See the GNU Lesser General Public License for more details.",
    "BSD-2-Clause": "Redistribution and use in source and binary forms, with or without\nmodification, are permitted provided that the following conditions are met:\n\n1. Redistributions of source code must retain the above copyright notice, this\n   list of conditions and the following disclaimer.\n2. Redistributions in binary form must reproduce the above copyright notice,\n   this list of conditions and the following disclaimer in the documentation\n   and/or other materials provided with the distribution.\n\nTHIS SOFTWARE IS PROVIDED BY THE COPYRIGHT HOLDERS AND CONTRIBUTORS \"AS IS\" AND\nANY EXPRESS OR IMPLIED WARRANTIES ARE DISCLAIMED.",
    "Apache-2.0": "// Licensed under the Apache License, Version 2.0 (the \"License\");\n// you may not use this file except in compliance with the License.\n// You may obtain a copy of the License at\n//     http://www.apache.org/licenses/LICENSE-2.0",
    "AGPL-3.0": "This program is free software: you can redistribute it and/or modify it under the terms of the GNU Affero General Public License as published by the Free Software Foundation, either version 3 of the License, or (at your option) any later version.",
}
NOTICES["BSD-3-Clause"] = NOTICES["BSD-2-Clause"].replace("\n\nTHIS", "\n3. Neither the name of the copyright holder nor the names of its contributors\n   may be used to endorse or promote products derived from this software\n   without specific prior written permission.\n\nTHIS")


def test_licence_notices_as_files_headers_and_inside(spark):
    rows = [(f"{kind}/{name}", how(t)) for name, t in NOTICES.items() for kind, how in (("file", lambda t: t), ("header", lambda t: t + "\n\n" + prose(3, 5000)), ("inside", lambda t: prose(5, 3000) + "\n" + t + "\n" + prose(4, 3000)))]
    rows += [(f"plain/{k}", prose(20 + k, 200)) for k in range(50)]
    got = {r.path: r.licence for r in licences.scan(spark.createDataFrame(rows, "path string, text string")).collect()}
    assert {p: x for p, x in got.items() if not p.startswith("plain")} == {p: p.split("/")[1] for p, _ in rows if not p.startswith("plain")}
    assert {x for p, x in got.items() if p.startswith("plain")} == {None}


def test_licence_cosine_by_hand(spark):
    templates = [("A", "licensed under the stone terms"), ("B", "licensed under the river terms, version 2.0"), ("B2", "licensed under the river terms, version 2.0")]
    texts = ["Licensed under the river terms v2\n" + prose(1, 30), "the stone and the licensed mill", None, "", "licensed under the stone terms", prose(2, 50)]
    files = spark.createDataFrame([(f"f{k}", t) for k, t in enumerate(texts)], "path string, text string")
    words = lambda t: [w for w in re.findall(r"[a-z0-9]+(?:[.-][a-z0-9]+)*", re.sub(r"\bv(?:ersion|\.)?[\s,]*([0-9])(?:\.0\b)?", r" version-\1 ", t.lower())) if len(w) > 1]
    df = Counter(w for t in texts for w in set(words(t or "")))
    n, held = licences.document_counts(files, templates)
    assert n == len(texts) and held == {w: df[w] for w in {x for _, t in templates for x in words(t)} if df[w]}
    known = {w for _, t in templates for w in words(t)}
    idf = lambda w: np.log((1 + n) / (1 + (df[w] if w in known else 0))) + 1
    vec = lambda ws: {w: k * idf(w) for w, k in Counter(ws).items()}

    def cos(a, b):
        size = lambda x: sum(v * v for v in x.values()) ** 0.5
        return sum(v * b.get(w, 0) for w, v in a.items()) / (size(a) * size(b)) if a and b else 0.0

    got = {r.path: r for r in licences.scan(files, templates=templates).collect()}
    for k, t in enumerate(texts):
        best = {name: 0.0 for name, _ in templates}
        if t and re.search("licen[sc]e", t, re.I):
            starts = [sum(len(words(x)) for x in t.split("\n")[:j]) for j, line in enumerate(t.split("\n")) if j == 0 or "icense" in line]
            for name, own in templates:
                best[name] = max(cos(vec(words(own)), vec(ws)) for ws in (words(t), *(words(t)[a : a + len(words(own))] for a in starts)))
        close = [(len(words(own)), best[name], name) for name, own in templates if best[name] >= max(licences.COSINE, max(best.values()) - licences.CLOSE)]
        want = max(close, key=lambda x: x[:2]) if close else (0, max(best.values()), None)
        assert got[f"f{k}"].cosine == pytest.approx(want[1]) and got[f"f{k}"].licence == want[2]
    assert got["f0"].licence == "B" and got["f4"].licence == "A"


def test_licences(spark):
    long = prose(6, 30_000) + "\nReleased under the MIT License.\n" * 2000
    rows = [("a/LICENSE", "Released under the MIT License."), ("a/b/x", None), ("a/b/y", "Licensed under the Apache License, Version 2.0."), ("c/z", "nothing"), (None, ""), ("a/b/x", None), ("d/long", long), ("LICENSE", None), ("a/e/LICENSE", "All rights reserved."), ("a/e/f/g", "")]
    rows += [("h/LICENSE", "Released under the MIT License."), ("h/a-LICENSE", "Licensed under CC BY 4.0."), ("h/w", "")]
    df = spark.createDataFrame(rows, "path string, text string").withColumn("licence", F.lit("x")).withColumn("cosine", F.lit(1)).withColumn("n", F.lit(2))
    found = licences.inherit(licences.scan(df), F.col("path").endswith("LICENSE")).collect()
    got = Counter((r.path, r.licence, r.origin, r.from_dir) for r in found)
    assert got == Counter({
        ("a/LICENSE", "MIT", "own", None): 1, ("a/b/x", "MIT", "inherited", "a"): 2, ("a/b/y", "Apache-2.0", "own", None): 1, ("c/z", None, None, None): 1, (None, None, None, None): 1, ("d/long", "MIT", "own", None): 1,
        ("LICENSE", None, None, None): 1, ("a/e/LICENSE", "Proprietary", "own", None): 1, ("a/e/f/g", "Proprietary", "inherited", "a/e"): 1,
        ("h/LICENSE", "MIT", "own", None): 1, ("h/a-LICENSE", "CC-BY-4.0", "own", None): 1, ("h/w", "CC-BY-4.0", "inherited", "h"): 1,
    })
    assert licences.inherit(licences.scan(df.filter("false")), F.lit(True)).collect() == []


def test_licence_inheritance_by_brute_force(spark):
    rng = np.random.default_rng(11)
    kinds = ["", "Released under the MIT License.", "Licensed under CC BY 4.0."]
    rows = [("/".join(rng.choice(["a", "b", "c"], rng.integers(0, 4)).tolist() + [f"f{k}" if rng.random() < 0.7 else f"LICENSE{k}"]), str(rng.choice(kinds, p=[0.6, 0.2, 0.2]))) for k in range(150)]
    scanned = licences.scan(spark.createDataFrame(rows, "path string, text string"))
    own = {r.path: (r.licence, r.cosine) for r in scanned.collect()}
    folder = lambda p: p.rpartition("/")[0]
    given = {}
    for p, (x, c) in own.items():
        if x and "LICENSE" in p:
            given[folder(p)] = min(given.get(folder(p), (0, "~")), (-c, x))

    def above(d):
        while True:
            if d in given:
                return given[d][1], d
            if not d:
                return None, None
            d = folder(d)

    for r in licences.inherit(scanned, F.col("path").contains("LICENSE")).collect():
        want, at = above(folder(r.path))
        assert (r.licence, r.origin, r.from_dir) == ((own[r.path][0], "own", None) if own[r.path][0] else (want, "inherited" if want else None, at))


def brute_counts(text: str) -> tuple:
    words = re.findall(r"[^\x20\x09-\x0d]+", text)
    windows, seen = defaultdict(list), set()
    for k in range(len(words) - 2):
        windows[tuple(words[k : k + 3])].append(k)
    for at in windows.values():
        if len(at) > 1:
            seen |= {k + j for k in at for j in range(3)}
    lines = [x for x in text.split("\n") if re.search(r"[^\x20\x09-\x0d]", x)]
    return len(words), sum(map(len, words)), len(re.findall(r"[#*$%&|<>]", text)), len(lines) - len(set(lines)), len(seen)


def test_quality(docs, empty):
    rows = [r for r in quality.judge(docs).collect() if r.doc_id is not None]
    for r in rows:
        want = brute_counts(TEXTS[r.doc_id] or "")
        assert (r.n_words, r.word_chars, r.n_symbols, r.n_dup_lines, r.n_repeat_words) == want
        assert r.base_failed == (want[0] < 50 or 100 * want[4] > 50 * want[0]) and (not r.kept or not r.base_failed)
    assert len(rows) == len(TEXTS) + 1 and quality.judge(empty).collect() == []


def quality_by_sql(rows) -> dict:
    duckdb = pytest.importorskip("duckdb")
    with duckdb.connect() as db:
        db.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR, lang VARCHAR)")
        db.executemany("INSERT INTO documents VALUES (?, ?, ?)", rows)
        found = db.execute(quality.SQL)
        names = [c[0] for c in found.description]
        return {r[0]: dict(zip(names, r, strict=True)) for r in found.fetchall()}


def test_quality_distances_reject(spark):
    """Texts that pass the base rules and are rejected by a distance alone; a lone language and a null one are compared with all."""
    rng = np.random.default_rng(12)
    names = ["".join(rng.choice(list("abdeghiklmnorstu"), 6)) for _ in range(400)]
    common = [w for w in quality.COMMON["en"]]

    def clean(n: int) -> str:
        return " ".join(str(rng.choice(common)) if rng.random() < 0.3 else str(rng.choice(names)) for _ in range(n))

    rows = [(k, clean(int(rng.integers(120, 400))), "en") for k in range(80)]
    junk = {
        100: (" ".join(w + "$#" for w in clean(150).split()), "en"), 101: (" | ".join(str(rng.choice(names)) for _ in range(300)).replace(" |", ""), "en"),
        102: (" ".join(f"#{k}$%" for k in range(150)), "xx"), 103: (" ".join(f"<{k}>&" for k in range(200)), None),
    }
    rows += [(k, t, lang) for k, (t, lang) in junk.items()] + [(200, clean(200), "yy"), (201, clean(200), None), (202, None, None), (203, "", "en"), (204, "short text", "zz")]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, lang string").withColumn("words", F.lit(1)).withColumn("failed", F.lit("x"))
    got = {r.doc_id: r for r in quality.judge(df).collect()}
    assert not any(got[k].base_failed for k in junk) and [k for k in junk if got[k].kept] == []
    assert all(got[k].kept for k in [*range(80), 200, 201]) and got[200].js_words is not None
    want = quality_by_sql(rows)
    assert {k: (r.kept, r.base_failed, r.js_chars, r.js_words) for k, r in got.items()} == {k: (r["kept"], r["base_failed"], r["js_chars"], r["js_words"]) for k, r in want.items()}
    # both distances of one text by hand
    sums = [sum(x) for x in zip(*(histograms(t) for k, t, lang in rows if lang == "en" and k != 7 and not got[k].base_failed), strict=True)]
    own = histograms(rows[7][1])
    for name, part in (("js_chars", slice(0, 6)), ("js_words", slice(6, None))):
        p, q = np.array(own[part]) / sum(own[part]), np.array(sums[part]) / sum(sums[part])
        kl = lambda a, b: sum(x * np.log2(x / y) for x, y in zip(a, b, strict=True) if x)
        assert got[7][name] == pytest.approx(((kl(p, (p + q) / 2) + kl(q, (p + q) / 2)) / 2) ** 0.5, abs=1e-6)


def histograms(text: str) -> list[int]:
    kinds = [("L", str.isalpha), ("d", lambda c: c in "0123456789"), ("s", lambda c: c in " \t\n\x0b\x0c\r"), ("#", lambda c: c in "#*$%&|<>"), ("m", lambda c: c in "!\"'()+,-./:;=?@[\\]^_`{}~")]
    chars = [sum(1 for c in text if test(c)) for _, test in kinds]
    words = text.split()
    hits = [sum(w == c for w in words) for c in quality.WORDS]
    return [*chars, len(text) - sum(chars), *hits, len(words) - sum(hits)]


def test_quality_alone(spark):
    """Without others there is no reference, and nothing is judged by distance."""
    one = spark.createDataFrame([(1, "% $ # " * 10 + " ".join(f"w{k}" for k in range(60)), "en")], "doc_id bigint, text string, lang string")
    r = quality.judge(one).first()
    assert r.kept and r.js_chars is None and r.js_words is None


def brute_print(text: str | None) -> int:
    words = (text or "").encode().lower().split()
    if not words:
        return 0
    grams = [b" ".join(words[k : k + 3]) for k in range(len(words) - 2)] or [b" ".join(words)]
    h = [xxhash.xxh64_intdigest(g, 42) for g in grams]
    return sum(1 << b for b in range(64) if 2 * sum(x >> b & 1 for x in h) > len(h))


def brute_classes(prints: dict) -> dict:
    ids, up = sorted(prints), {k: k for k in prints}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a in ids:
        for b in ids:
            if a < b and (prints[a] ^ prints[b]).bit_count() <= 3:
                x, y = root(a), root(b)
                up[max(x, y)] = min(x, y)
    return {k: root(k) for k in ids}


def test_simhash(docs, empty):
    prints = {k: brute_print(t) for k, t in enumerate(TEXTS)}
    got = {r.doc_id: r for r in simhash.near_duplicates(docs).collect() if r.doc_id is not None}
    assert {k: r.fingerprint for k, r in got.items()} == {k: f"{v:016x}" for k, v in prints.items()}
    assert {k: r.component_id for k, r in got.items()} == brute_classes(prints)
    assert simhash.near_duplicates(empty).collect() == []


@pytest.mark.parametrize("levels", [0, 3])
def test_vantage_points_lose_no_link(levels):
    rng = np.random.default_rng(levels)
    base = rng.integers(0, 2**63, 300).astype(np.uint64)
    near = base[:100] ^ (np.uint64(1) << rng.integers(0, 64, 100).astype(np.uint64)) ^ (np.uint64(1) << rng.integers(0, 64, 100).astype(np.uint64))
    tight = np.array([7 ^ 1 << k for k in range(60)], np.uint64)
    fps = np.unique(np.concatenate([base, near, tight]))
    found = [(a, b) for _, own, guests in simhash.deal(fps, simhash.plant(fps, levels), 3) for a, b in zip(*(x.tolist() for x in simhash.links(own, guests, 3, leaf=8)), strict=True)]
    up = {x: x for x in fps.tolist()}

    def root(x):
        while up[x] != x:
            x = up[x]
        return x

    for a, b in found:
        assert (a ^ b).bit_count() <= 3
        x, y = root(a), root(b)
        up[max(x, y)] = min(x, y)
    assert {x: root(x) for x in up} == brute_classes({x: x for x in fps.tolist()})


def test_toxicity_learns_terms(spark, docs, empty):
    rows = [(k, prose(k, 40) + (" scumbag vermin" if k % 2 else "")) for k in range(400)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    labels = spark.createDataFrame([(k, k % 2) for k in range(300)] + [(None, 1), (3, None)], "doc_id bigint, toxic int")
    model = toxicity.learn(d, labels, F.lit(True))
    got = {r.doc_id: r.score for r in toxicity.score(d, model).collect()}
    assert all((got[k] >= 0.7) == bool(k % 2) for k in range(300, 400))
    odd = toxicity.score(docs, model).collect()
    assert len(odd) == len(TEXTS) + 2 and all(0 <= r.score <= 1 for r in odd)
    flat = toxicity.learn(d, labels.filter("false"), F.lit(True))
    assert len({r.score for r in toxicity.score(d, flat).collect()}) == 1


def brute_terms(text: str) -> set:
    words = re.findall(r"[^\W\d_]+", text.lower())
    begun = Counter((n, w[:n]) for w in words for n in toxicity.BEGINNINGS if len(w) > n)
    return {("word", w) for w in words} | {("begins", *b) for b in begun} | {("dense", *b) for b, k in begun.items() if k >= 2 and k * toxicity.DENSE >= len(words)}


def test_toxicity_terms():
    texts = ["Ab abcdefg abcdefg", "", prose(8, 300), "stones stony " + prose(9, 400), "é1é2 ÉÉÉÉÉÉ"]
    found = toxicity.terms(texts)
    assert [len(x) for x in found] == [len(brute_terms(t)) for t in texts]  # no two of these few share a bucket
    short = toxicity.CHUNK
    try:
        toxicity.CHUNK = 64
        assert all((a == b).all() for a, b in zip(found, toxicity.terms(texts), strict=True))
    finally:
        toxicity.CHUNK = short


def test_toxicity_score_and_gradient():
    rng = np.random.default_rng(6)
    w, v, bias, rows, y = rng.normal(size=12), rng.normal(size=(12, 4)), -0.4, [np.array([0, 3, 5]), np.array([2]), np.array([1, 3, 4, 7, 11])], np.array([1.0, 0.0, 1.0])

    def plain(w, v, bias):
        z = [bias + sum(w[i] for i in x) + sum(float(v[i] @ v[j]) for i in x for j in x if i < j) / len(x) ** 0.5 for x in rows]
        return sum(np.log1p(np.exp(-a)) if k else np.log1p(np.exp(a)) for a, k in zip(z, y, strict=True)), z

    total, at, gw, gf, gb = toxicity.gradient(w, v, bias, rows, y)
    assert total == pytest.approx(plain(w, v, bias)[0]) and at.tolist() == [0, 1, 2, 3, 4, 5, 7, 11]
    assert [toxicity.Machine(bias, w, v, None)._of(x) for x in rows] == pytest.approx([1 / (1 + np.exp(-z)) for z in plain(w, v, bias)[1]])
    for k, i in enumerate(at):
        step = np.eye(12)[i] * 1e-5
        assert gw[k] == pytest.approx((plain(w + step, v, bias)[0] - plain(w - step, v, bias)[0]) / 2e-5, abs=1e-5)
        for f in range(4):
            step = np.zeros((12, 4))
            step[i, f] = 1e-5
            assert gf[k, f] == pytest.approx((plain(w, v + step, bias)[0] - plain(w, v - step, bias)[0]) / 2e-5, abs=1e-5)
    assert gb == pytest.approx((plain(w, v, bias + 1e-5)[0] - plain(w, v, bias - 1e-5)[0]) / 2e-5, abs=1e-5)


def test_toxicity_learns_interactions(spark):
    """Toxic is one of two words, not both: no word tells alone, and weights alone fail."""
    rng = np.random.default_rng(1)
    marks = rng.random((3000, 2)) < 0.5
    rows = [(k, " ".join(rng.permutation([*rng.choice(WORDS, 30), *(["scumbag"] if a else []), *(["villagers"] if b else [])])), int(a != b)) for k, (a, b) in enumerate(marks.tolist())]
    d = spark.createDataFrame(rows, "doc_id bigint, text string, toxic int")
    machine = toxicity.learn(d, d, F.col("doc_id") < 2000)
    got = {r.doc_id: r.score for r in toxicity.score(d, machine).collect()}
    assert np.mean([(got[k] >= 0.5) == bool(y) for k, _, y in rows[2000:]]) > 0.98
    own, y = toxicity.terms([t for _, t, _ in rows[:2000]]), np.array([y for *_, y in rows[:2000]], np.float32)
    linear = toxicity.fit(own, y, np.flatnonzero(machine.known), factors=0)
    assert np.mean([(s >= 0.5) == bool(y) for s, (*_, y) in zip(linear.scores([t for _, t, _ in rows[2000:]]), rows[2000:], strict=True)]) < 0.8  # three of the four cases are the most that weights can get right


def test_toxicity_on_held_out_rows(spark):
    docs, labels = (spark.read.parquet(f"/root/testdata/sf0.1/{t}.parquet") for t in ("documents", "labels"))
    machine = toxicity.learn(docs, labels, ~remainder_is(labels["doc_id"], 3, 1))
    truth = {r.doc_id: r.y for r in labels.filter(remainder_is(labels["doc_id"], 3, 1)).groupBy("doc_id").agg(F.max("toxic").alias("y")).collect()}
    got = {r.doc_id: r.score >= 0.7 for r in toxicity.score(docs.join(labels.select("doc_id").distinct(), "doc_id", "left_semi"), machine).collect()}
    assert np.mean([got[k] for k, y in truth.items() if y]) > 0.88 and np.mean([got[k] for k, y in truth.items() if not y]) < 0.005


def test_urls(spark):
    rows = ["https://A.Example.com/en/7?x", "http://example.com/en/1", "https://b.net/de/1#y", "https://example.net/de/8", "ftp://x.org", None, "nonsense", "https://www.lucky-casino.info/bonus", "https://notcom/en/", "https://com/en/"]
    got = {r.page_id: r for r in urls.judge(spark.createDataFrame(list(enumerate(rows)), "page_id bigint, url string"), RULES).collect()}
    assert [(got[k].host, got[k].path, got[k].rule) for k in range(10)] == [
        ("a.example.com", "/en/7", "example.com/en/7"), ("example.com", "/en/1", "com/en/"), ("b.net", "/de/1", "net/de/"), ("example.net", "/de/8", "example.net/de/8"), ("x.org", "", None),
        ("", "", None), ("", "", None), ("www.lucky-casino.info", "/bonus", None), ("notcom", "/en/", None), ("com", "/en/", "com/en/"),
    ]
    assert [got[k].verdict for k in (0, 1, 2, 3, 7)] == ["allow", "block", "allow", "block", "block"]
    w, b = urls.train()
    assert all(r.score == pytest.approx(1 / (1 + np.exp(-(sum(w[x] for x in brute_buckets(r.host, r.path)) / len(brute_buckets(r.host, r.path)) ** 0.5 + b)))) for r in got.values())


def brute_buckets(host: str, path: str) -> set:
    out = set()
    for kind, s in (("h", "^" + host + "$"), ("p", "^" + path + "$")):
        for n in (3, 4, 5):
            out |= {zlib.crc32((kind + s[k : k + n]).encode()) % urls.BUCKETS for k in range(len(s)) if k + n <= len(s) or k == 0}
    return out


def test_url_table_holds_no_host_of_the_tables(spark):
    own = {urls.parse(u)[0] for u, _ in urls.labelled()}
    stems = {h.rsplit(".", 1)[0].rsplit(".", 1)[-1] for h in own}
    judged = {urls.parse(r.url)[0] for sf in ("sf0.001", "sf0.01", "sf0.1") for r in spark.read.parquet(f"/root/testdata/{sf}/pages.parquet").select("url").distinct().collect()}
    assert judged and not own & judged
    assert not stems & {part for h in judged for part in h.split(".")[:-2]} - {"www", "m", "blog"}


def test_url_gradient_and_unseen_sites():
    rng = np.random.default_rng(2)
    w, bias, x = rng.normal(size=urls.BUCKETS), 0.3, np.array([3, 70, 500, 9000])
    for y in (0, 1):
        _, own, g = urls.loss(w, bias, x, y, 0.1)
        for k, at in enumerate(x):
            up, down = w.copy(), w.copy()
            up[at], down[at] = up[at] + 1e-5, down[at] - 1e-5
            assert own[k] == pytest.approx((urls.loss(up, bias, x, y, 0.1)[0] - urls.loss(down, bias, x, y, 0.1)[0]) / 2e-5, abs=1e-6)
        assert g == pytest.approx((urls.loss(w, bias + 1e-5, x, y, 0.1)[0] - urls.loss(w, bias - 1e-5, x, y, 0.1)[0]) / 2e-5, abs=1e-6)
    rows, part = urls.labelled(), lambda u: zlib.crc32(urls.parse(u)[0].encode()) % 4
    w, b = urls.learn([r for r in rows if part(r[0])])
    judged = [(y, urls.probability(w, b, *urls.parse(u)) >= urls.THRESHOLD) for u, y in rows if not part(u)]
    assert np.mean([p for y, p in judged if y]) > 0.9 and np.mean([p for y, p in judged if not y]) < 0.02


def test_url_rules_against_brute_force():
    rng = np.random.default_rng(4)
    names, heads = ["a", "b", "a.b", "b.a", "a.b.a", "b.b", "ab"], ["", "/", "/x", "/x/y", "/y"]
    chosen = [(str(rng.choice(["allow", "block"])), h, p) for h in names[:6] for p in heads if rng.random() < 0.5]
    known = urls.Rules(chosen)
    for _ in range(2000):
        host, path = ".".join(rng.choice(["a", "b", "ab", ""], rng.integers(1, 6))), str(rng.choice(["", "/", "/x", "/x/y/z", "/yy"]))
        fits = [(len(h) + len(p), len(h), h + p, v) for v, h, p in chosen if (host == h or host.endswith("." + h)) and path.startswith(p)]
        assert known.match(host, path) == (max(fits)[2:] if fits else (None, None))
    assert urls.Rules([]).match("a.b", "/") == (None, None)


def test_urls_odd_rows(spark):
    long = "https://" + "a." * 300_000 + "example.com/en/7" + "z" * 300_000
    rows = [(None, "https://x.org/es/1", "h", 1.0), (1, long, "h", 1.0), (1, long, "h", 1.0), (2, "://", None, None), (3, "", "", 0.0), (4, "https:///p?q", "", 0.0), (5, "https://h#f?/x", "", 0.0)]
    df = spark.createDataFrame(rows, "page_id bigint, url string, host string, score double")
    got = urls.judge(df, RULES).collect()
    assert Counter(r.page_id for r in got) == {None: 1, 1: 2, 2: 1, 3: 1, 4: 1, 5: 1}
    by = {r.page_id: r for r in got}
    assert by[None].rule == "org/es/" and by[1].rule == "example.com/en/7" and by[1].path == "/en/7" + "z" * 300_000
    assert [(by[k].host, by[k].path) for k in (2, 3, 4, 5)] == [("", ""), ("", ""), ("", "/p"), ("h", "")]
    assert urls.judge(df.filter("false"), RULES).collect() == []


def test_url_rules_verdicts(spark):
    rows = {"https://museum.com/en/1": "block", "https://www.example.com/en/7.html": "allow", "https://casino-win.net/de/1": "allow", "https://museum.example.net/de/8": "block", "https://museum.org/es/": "block"}
    got = urls.judge(spark.createDataFrame(list(enumerate(rows)), "page_id bigint, url string"), RULES).orderBy("page_id").collect()
    assert [r.rule for r in got] == ["com/en/", "example.com/en/7", "net/de/", "example.net/de/8", "org/es/"]
    assert [r.verdict for r in got] == list(rows.values())


def test_mix(docs, empty):
    rows = mixing.mix(docs).collect()
    assert len(rows) == len(TEXTS) + 2
    size = lambda t: len(re.findall(r"[^\x20\x09-\x0d]+", t or ""))
    assert all(r.size == size(TEXTS[r.doc_id]) for r in rows if r.doc_id is not None)
    assert all(r.taken <= 3 * r.size and (r.size == 0 or r.taken % r.size == 0) for r in rows)
    assert sum({(r.source_size, r.target) for r in rows} and [t for _, t in {(r.source_size, r.target) for r in rows}]) == pytest.approx(sum(r.size for r in rows))
    assert sorted(map(str, mixing.mix(docs).collect())) == sorted(map(str, rows)) and mixing.mix(empty).collect() == []


def test_mix_cell_ends_at_the_rest(spark):
    duckdb = pytest.importorskip("duckdb")
    rows = [(k, prose(k, 10), "ab"[k // 3]) for k in range(6)]
    got = {r.doc_id: (r.size, r.source_size, r.target, r.taken) for r in mixing.mix(spark.createDataFrame(rows, "doc_id bigint, text string, source string")).collect()}
    with duckdb.connect() as db:
        db.execute("CREATE TABLE documents (doc_id BIGINT, text VARCHAR, source VARCHAR)")
        db.executemany("INSERT INTO documents VALUES (?, ?, ?)", rows)
        want = {r[0]: r[1:] for r in db.execute(mixing.SQL).fetchall()}
    assert got == want
    assert [sum(got[k][3] for k in ids) for ids in ((0, 1, 2), (3, 4, 5))] == [20, 40]


def brute_copies(sizes: list[int], weights: list[float], target: float, most: int = 3) -> list[float]:
    """Expected copies, by bisection of the level."""
    low, high = 0.0, 1e9
    for _ in range(200):
        level = (low + high) / 2
        if sum(s * min(most, level * w) for s, w in zip(sizes, weights, strict=True)) < target:
            low = level
        else:
            high = level
    return [min(most, low * w) for w in weights]


def test_mix_includes_by_weight(spark):
    """Over 200 sources alike, each with its own random numbers, every document is taken as often as its weight says."""
    rng = np.random.default_rng(8)
    sizes = [int(x) for x in rng.integers(1, 400, 60)]
    rows = [(1000 * r + k, "w " * n, f"s{r:03d}") for r in range(200) for k, n in enumerate(sizes)]
    got = mixing.mix(spark.createDataFrame(rows, "doc_id bigint, text string, source string"), weights=(1,)).collect()
    expected = brute_copies(sizes, [len(f"{n:b}") for n in sizes], sum(sizes))
    assert min(expected) < 0.8 and max(expected) > 1.05
    times, away = defaultdict(list), []
    for r in got:
        times[r.doc_id % 1000].append(r.taken / r.size)
    for k, want in enumerate(expected):
        part = want - int(want)
        assert all(int(want) <= t <= int(want) + 1 for t in times[k]) and len(times[k]) == 200
        away.append((np.mean(times[k]) - want) / (part * (1 - part) / 200) ** 0.5)
    assert max(map(abs, away)) < 4 and np.mean(np.abs(away) < 3) > 0.95 and abs(np.mean(away)) < 0.5
    by_source = Counter()
    for r in got:
        by_source[r.doc_id // 1000] += r.taken
    assert all(abs(n - sum(sizes)) <= max(sizes) / 2 for n in by_source.values())


def test_mix_with_odds(spark):
    """Certain copies go out first, the level is solved again for the others, and odd weights are borne."""
    rows = [(k, "w " * 10, "a", [50.0, 1.0, 1.0, None, float("nan"), -2.0, 0.0, 2.0][k % 8], 1) for k in range(80)] + [(100 + k, "w " * 10, "b", 1.0, 1) for k in range(200)] + [(None, f"no id {k}", "b", 1.0, 1) for k in range(5)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string, source string, tilt double, size int")
    got = mixing.mix(df, weights=(1,), odds="tilt", carry=("tilt",)).collect()
    assert len(got) == len(rows)
    in_a = [r for r in got if r.doc_id is not None and r.doc_id < 80]
    target = in_a[0].target
    assert all(r.taken == 30 for r in in_a if r.tilt == 50.0) and abs(sum(r.taken for r in in_a) - target) <= 5
    expected = brute_copies([10] * 80, [{50.0: 50.0, 2.0: 2.0}.get(r.tilt, 1.0) for r in sorted(in_a, key=lambda r: r.doc_id)], target)
    assert all(int(m) <= r.taken / 10 <= int(m) + 1 for m, r in zip(expected, sorted(in_a, key=lambda r: r.doc_id), strict=True))
    assert sorted(map(str, mixing.mix(df, weights=(1,), odds="tilt", carry=("tilt",)).collect())) == sorted(map(str, got))


def test_targets_reshare():
    due = mixing.targets([("a", 10), ("b", 1000), ("c", 5), (None, 985)])
    assert due["a"] == 30 and due["c"] == 15 and due["b"] == pytest.approx(2 * due[None]) and sum(due.values()) == pytest.approx(2000)


EMAIL, IP = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"), re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")


def test_personal_data_patterns():
    rng = np.random.default_rng(3)
    for _ in range(3000):
        t = "".join(rng.choice(list("ab1.2@.-_+ 9"), 40))
        assert pii.emails(t) == [m.span() for m in EMAIL.finditer(t)]
        assert pii.addresses(t) == [m.span() for m in IP.finditer(t) if all(int(p) <= 255 for p in m[0].split("."))]
    t = "card 4111 1111 1111 1111, bad 4111 1111 1111 1112, call +49 (30) 1234-567 or +1 2"
    assert [t[a:b] for a, b in pii.base_spans(t)[2]] == ["4111 1111 1111 1111"] and [t[a:b] for a, b in pii.base_spans(t)[3]] == ["+49 (30) 1234-567"]


def test_personal_data_contexts(spark, docs, empty):
    rows = [(k, f"mill stone please write to user{k}@mail.example.com or ask") for k in range(6)] + [(10, "so please write to AB-77123-X today"), (11, "river AB-99999-X bread"), (12, None)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    model = pii.bootstrap(d)
    assert set(model) == {"write to"}
    got = {r.doc_id: r for r in pii.find(d, model).collect()}
    assert got[10].spans == "context:19:29" and got[11].spans == "" and got[12].base_sha256 == hashlib.sha256(b"").hexdigest() and got[0].n_email == 1
    assert {r.doc_id: r.text for r in pii.redact(d, model).collect()}[10] == "so please write to <CONTEXT> today"
    assert pii.bootstrap(empty) == {} and len(pii.find(docs, {}).collect()) == len(TEXTS) + 2


def test_personal_data_behind_signs(spark):
    forms = {"(AB-77123-X)": (1, 11), "#AB77123": (1, 8), '"AB77123"': (1, 8), "id=AB77123": (0, 10), "AB-77123-X,": (0, 10)}
    rows = [(k, f"mill stone please write to <user{k}@mail.example.com> or ask") for k in range(6)] + [(10 + k, f"so please write to {x} today") for k, x in enumerate(forms)]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    model = pii.bootstrap(d)
    assert set(model) == {"write to"}
    got = {r.doc_id: r.spans for r in pii.find(d, model).collect()}
    assert [got[10 + k] for k in range(len(forms))] == [f"context:{19 + a}:{19 + b}" for a, b in forms.values()]
    t = "to \"a@b.c,d@e.f\"\t(x1) y"
    assert pii.token_starts(t, [(4, 9), (10, 15), (18, 20), (22, 23)]) == [3, 3, 17, 22]


def test_personal_data_rare_contexts(spark):
    rows = [(k, f"mill stone of the R{k:06d} river and also in to B{k:06d} bread") for k in range(40)] + [(100 + k, f"stone please write to user{k}@mail.example.com or ask") for k in range(3)] + [(200, "Ünd ÉTÉ writé to x")]
    d = spark.createDataFrame(rows, "doc_id bigint, text string")
    assert set(pii.bootstrap(d, max_patterns=1)) == {"write to"}
    with pytest.raises(ValueError):
        pii.bootstrap(d, max_patterns=0)
    wanted = spark.createDataFrame([("of the",), ("write to",), ("ünd été",), ("not there",)], "pattern string")
    assert {r.pattern: r.total for r in pii.totals(d, wanted).collect()} == {"of the": 40, "write to": 3, "ünd été": 1}


def test_remainders():
    assert zlib.crc32(b"17") % 4 in range(4)
