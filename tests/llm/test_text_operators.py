"""Toxicity, decontamination, PII, licences, URLs, language, language model, mixing, pipeline."""

import hashlib
import math
import random
import re
import time
import tracemalloc
import zlib
from collections import Counter

import duckdb
import numpy as np
import pandas as pd
import pyarrow as pa
import pytest
from conftest import LARGE, MEDIUM, SMALL
from pyspark.sql import functions as F

from evenmerge.llm import decontamination as dec
from evenmerge.llm import hmm, language, licenses, mixing, pii, toxicity, urls
from evenmerge.llm.queries import ORACLES, QUERIES

DOCS = "doc_id bigint, text string, lang string, source string, n_chars bigint"
ODD = [(1, None, None, None, None), (2, "", "en", "a", 0), (2, "", "en", "a", 0), (None, "Some plain text.", "en", None, 3), (4, "word " * 40_000, "en", "b", 200_000), (5, "\t \n", "de", "b", 3)]


@pytest.fixture(scope="module")
def odd(spark):
    return spark.createDataFrame(ODD, DOCS).withColumn("score", F.lit("mine")).withColumn("rid", F.lit(1))


@pytest.fixture(scope="module")
def docs(spark):
    return spark.read.parquet(f"{SMALL}/documents.parquet")


# mixing
def test_mix_hits_targets(spark):
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    got = mixing.mix(docs).toPandas()
    again = mixing.mix(docs.repartition(7)).toPandas()
    assert len(got) == docs.count()
    assert (got.set_index("doc_id").taken == again.set_index("doc_id").taken.reindex(got.doc_id)).all()
    per = got.groupby("source").agg(size=("size", "sum"), held=("source_size", "first"), target=("target", "first"), taken=("taken", "sum"), largest=("size", "max"))
    assert (per["size"] == per.held).all()
    assert math.isclose(per.target.sum(), per["size"].sum(), rel_tol=1e-9)
    assert (abs(per.taken - per.target) <= per.largest + 1).all()
    assert (got.taken <= 3 * got["size"]).all() and (got.taken == got.copies * got["size"]).all()


def brute_targets(sizes, weights=(1, 2, 3), cap=3.0):
    names = sorted(sizes, key=lambda s: (s is None, s or ""))
    weight = {s: weights[i % len(weights)] for i, s in enumerate(names)}
    total, capped = float(sum(sizes.values())), set()
    while True:
        left = total - sum(cap * sizes[s] for s in capped)
        free = [s for s in names if s not in capped]
        share = {s: left * weight[s] / sum(weight[f] for f in free) for s in free}
        over = [s for s in free if share[s] > cap * sizes[s] * (1 + 1e-12)]
        if not over:
            return {s: cap * sizes[s] if s in capped else share[s] for s in names}
        capped |= set(over)


def test_mix_targets_reshare(spark):
    rng = random.Random(1)
    for _ in range(3):
        sizes = {f"s{i}": rng.choice([1, 5, 40, 900, 20_000]) for i in range(9)} | {None: 7, "empty": 0}
        totals = spark.createDataFrame([(s, n, 1) for s, n in sizes.items()], "source string, source_size bigint, units bigint")
        got = {r.source: r.target for r in mixing.source_targets(totals).collect()}
        want = brute_targets(sizes)
        assert all(math.isclose(got[s], want[s], rel_tol=1e-9, abs_tol=1e-9) for s in sizes)


def test_mix_keeps_expectation(spark):
    rows = [(i, "w " * (1 + i % 4), "en", "a" if i % 3 else "b", 0) for i in range(240)]
    df = spark.createDataFrame(rows, DOCS)
    runs = pd.concat([mixing.mix(df, seed=s, chunk=16).toPandas() for s in range(8)])
    share = runs.groupby("source").apply(lambda g: (g.taken.sum() / g["size"].sum()) - g.target.iloc[0] / g.source_size.iloc[0], include_groups=False)
    assert (share.abs() < 0.02).all()
    mean = runs.groupby(["source", "size"]).copies.mean().unstack()
    assert (mean.max(axis=1) - mean.min(axis=1) < 0.25).all()


def test_mix_odd_rows(spark, odd):
    got = mixing.mix(odd).collect()
    assert len(got) == len(ODD)
    assert {r.source_size for r in got if r.source is None} == {3}
    assert all(r.taken == 0 for r in got if r.size == 0)
    assert mixing.mix(odd.limit(0)).count() == 0


# licences
def test_license_sql(spark):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW documents AS SELECT * FROM read_parquet('{MEDIUM}/documents.parquet')")
    want = sorted(con.sql(ORACLES["op5_license_scan"]).fetchall())
    got = sorted((r.doc_id, r.n_licenses, r.licenses) for r in QUERIES["op5_license_scan"](spark, MEDIUM).collect())
    assert got == want and any(r[1] for r in got)


def test_license_rules(spark):
    mit = "MIT License\n\nPermission is hereby granted, free of charge, to any person obtaining a copy\nof this software and associated documentation files (the \"Software\"), to deal\nin the Software without restriction, including without limitation the rights\nto use, copy, modify, merge, publish, distribute, sublicense, and/or sell\ncopies of the Software, and to permit persons to whom the Software is\nfurnished to do so, subject to the following conditions:\n"
    rows = [(1, mit), (2, "junk junk\nLicensed under CC BY-NC 4.0.\nmore"), (3, "see the GNU General Public Licence"), (4, None), (5, ""), (6, "Released under the MIT License. Licensed under the Apache License, Version 2.0."), (7, "ALL RIGHTS RESERVED.")]
    got = {r.doc_id: r.licenses for r in licenses.scan(spark.createDataFrame(rows, "doc_id int, text string")).collect()}
    assert got == {1: ["mit"], 2: ["cc-by-nc-4.0"], 3: [], 4: [], 5: [], 6: ["apache-2.0", "mit"], 7: ["all-rights-reserved"]}
    assert all(any(cue in s for cue in licenses.RAW_CUES) for listed in licenses.SENTENCES.values() for s in listed)
    assert all(set(run) <= set(licenses.SENTENCES) for _, run in licenses.RULES)


def test_license_notices_with_inner_sentence_ends(spark):
    gpl = "This program is free software{} you can redistribute it and/or modify\nit under the terms of the GNU General Public License as published by\nthe Free Software Foundation{} either version {} of the License, or\n(at your option) any later version.\n\nThis program is distributed in the hope that it will be useful,\nbut WITHOUT ANY WARRANTY; without even the implied warranty of\nMERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the\nGNU General Public License for more details.\n"
    mpl = "This Source Code Form is subject to the terms of the Mozilla Public\nLicense, v. 2.0. If a copy of the MPL was not distributed with this\nfile, You can obtain one at https://mozilla.org/MPL/2.0/.\n"
    rows = [(1, gpl.format(":", ",", 3)), (2, gpl.format(";", ",", 2)), (3, mpl), (4, mpl.replace("\n", " ")), (5, "This program is free software; it is nice. 2 0")]
    got = {r.doc_id: (r.licenses, r.sentence_ids) for r in licenses.scan(spark.createDataFrame(rows, "doc_id int, text string")).collect()}
    assert got == {1: (["gpl-3.0-or-later"], ["gpl_redistribute", "gpl_hope"]), 2: (["gpl-2.0-or-later"], ["gpl2_redistribute", "gpl_hope"]), 3: (["mpl-2.0"], ["mpl_notice"]), 4: (["mpl-2.0"], ["mpl_notice"]), 5: ([], [])}


APACHE = """Copyright 2020 The Authors

Licensed under the Apache License, Version 2.0 (the "License");
you may not use this file except in compliance with the License.
You may obtain a copy of the License at

    http://www.apache.org/licenses/LICENSE-2.0

Unless required by applicable law or agreed to in writing, software
distributed under the License is distributed on an "AS IS" BASIS,
WITHOUT WARRANTIES OR CONDITIONS OF ANY KIND, either express or implied.
See the License for the specific language governing permissions and
limitations under the License.
"""
LGPL = """This library is free software; you can redistribute it and/or
modify it under the terms of the GNU Lesser General Public
License as published by the Free Software Foundation; either
version 2.1 of the License, or (at your option) any later version.

This library is distributed in the hope that it will be useful,
but WITHOUT ANY WARRANTY; without even the implied warranty of
MERCHANTABILITY or FITNESS FOR A PARTICULAR PURPOSE.  See the GNU
Lesser General Public License for more details.
"""
BSD = """Copyright (c) 2020, X. All rights reserved.

Redistribution and use in source and binary forms, with or without
modification, are permitted provided that the following conditions are met:

1. Redistributions of source code must retain the above copyright notice, this
   list of conditions and the following disclaimer.

2. Redistributions in binary form must reproduce the above copyright notice,
   this list of conditions and the following disclaimer in the documentation
   and/or other materials provided with the distribution.
"""
BSD3 = BSD + """
3. Neither the name of the copyright holder nor the names of its
   contributors may be used to endorse or promote products derived from
   this software without specific prior written permission.
"""
GPL2 = LGPL.replace("library", "program").replace("Lesser ", "").replace("2.1", "2")
AGPL = LGPL.replace("library", "program").replace("Lesser ", "Affero ").replace("2.1", "3").replace("Foundation;", "Foundation,")
REAL = [(APACHE, ["apache-2.0"]), (LGPL, ["lgpl-2.1-or-later"]), (BSD, ["all-rights-reserved", "bsd-2-clause"]), (BSD3, ["all-rights-reserved", "bsd-3-clause"]), (GPL2, ["gpl-2.0-or-later"]), (AGPL, ["agpl-3.0-or-later"])]


@pytest.mark.parametrize("form", ["plain", "hash", "star", "one line", "windows"])
def test_license_notices_as_they_stand(spark, form):
    dress = {
        "plain": lambda t: t, "hash": lambda t: "".join(f"# {x}\n" for x in t.splitlines()), "star": lambda t: "/*\n" + "".join(f" * {x}\n" for x in t.splitlines()) + " */\nint x;",
        "one line": lambda t: t.replace("\n\n", ". ").replace("\n", " ").replace(":.", ":").replace("..", "."), "windows": lambda t: t.replace("\n", "\r\n"),
    }[form]
    rows = [(i, dress(t)) for i, (t, _) in enumerate(REAL)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r.doc_id: r.licenses for r in licenses.scan(df).collect()}
    assert got == {i: want for i, (_, want) in enumerate(REAL)}
    con = duckdb.connect()
    documents = pd.DataFrame(rows, columns=["doc_id", "text"])
    con.register("documents", documents)
    assert {d: sql.split(";") for d, _, sql in con.sql(ORACLES["op5_license_scan"]).fetchall()} == got


def test_license_odd_rows(spark, odd):
    many = odd.withColumn("sentence_ids", F.lit("clash")).withColumn("licenses", F.lit(7))
    got = licenses.scan(many).collect()
    assert len(got) == len(ODD) and all(r.licenses == [] and r.sentence_ids == [] for r in got)
    assert licenses.scan(many.limit(0)).count() == 0
    long = spark.createDataFrame([(1, "All rights reserved. " * 20_000), (1, "All rights reserved. " * 20_000)], "doc_id int, text string")
    assert [r.licenses for r in licenses.scan(long).collect()] == [["all-rights-reserved"]] * 2


# urls
def test_urls(spark):
    cases = [("http://Blog.Example.COM/en/7?x", "blog.example.com", "/en/7", "example.com/en/7", "allow"), ("https://a.com/en/8#t", "a.com", "/en/8", "com/en/", "block"), ("http://example.net/de/8", "example.net", "/de/8", "example.net/de/8", "block"), ("http://xnet/de/1", "xnet", "/de/1", None, None), ("no scheme", "", "", None, None), (None, "", "", None, None), ("x://org/es/", "org", "/es/", "org/es/", "block"), ("http://h?q=/en/", "h", "", None, None), ("ftp://É.com/en/", "É.com", "/en/", "com/en/", "block"), ("a://b://c/d", "b:", "//c/d", None, None)]
    pages = spark.createDataFrame([(i, c[0], "h") for i, c in enumerate(cases)], "page_id bigint, url string, host string").drop("host")
    got = {r.page_id: r for r in urls.judge(pages, urls.train(spark)).collect()}
    for i, (_, host, path, rule, verdict) in enumerate(cases):
        assert (got[i].host, got[i].path, got[i].rule) == (host, path, rule)
        assert got[i].verdict == verdict if verdict else got[i].verdict in ("allow", "block")


def test_url_model_learns(spark):
    weights = urls.train(spark)
    spam = spark.createDataFrame([(1, "http://casino-spam.example.fr/zz"), (2, "http://gardens.example.fr/en/5")], "page_id int, url string")
    got = {r.page_id: r.score for r in urls.judge(spam, weights, rules=[]).collect()}
    assert got[1] > urls.THRESHOLD > got[2]


def test_url_model_on_held_out_rows(spark):
    train, held = urls.parted(urls.labelled_urls())
    assert not {u for _, u in train} & {u for _, u in held} and len(held) >= 40
    pages = spark.read.parquet(f"{MEDIUM}/pages.parquet")
    hosts = {r[0] for r in pages.select(urls.host_of(F.col("url"))).distinct().collect()}
    assert not hosts & {u.split("/")[2] for _, u in train}  # nothing of what is judged is learnt
    df = spark.createDataFrame([(i, u) for i, (_, u) in enumerate(held)], "page_id int, url string")
    got = {r.page_id: r.verdict for r in urls.judge(df, urls.train(spark), rules=[]).collect()}
    right = {y: [got[i] == ("block" if y else "allow") for i, (z, _) in enumerate(held) if z == y] for y in (0, 1)}
    assert sum(right[0]) >= 0.95 * len(right[0]) and sum(right[1]) >= 0.8 * len(right[1])


def test_url_sql(spark):
    con = duckdb.connect()
    con.sql(f"CREATE VIEW pages AS SELECT * FROM read_parquet('{SMALL}/pages.parquet')")
    con.sql("CREATE VIEW odd AS SELECT * FROM (VALUES (1, NULL), (2, ''), (3, 'no scheme'), (4, 'http://Blog.Example.COM/en/7?x'), (5, 'a://b://c/d'), (6, 'x://h')) t(page_id, url)")
    plain = lambda rows: sorted(((r["page_id"], r["host"], r["path"], r["rule"], r["verdict"], r["score"]) for r in rows), key=str)
    asked = lambda sql: [dict(zip(("page_id", "host", "path", "rule", "verdict", "score"), r, strict=True)) for r in con.sql(sql).fetchall()]
    assert plain(asked(ORACLES["op3_url_filter"])) == plain(QUERIES["op3_url_filter"](spark, SMALL).collect())
    pages = spark.createDataFrame([(1, None), (2, ""), (3, "no scheme"), (4, "http://Blog.Example.COM/en/7?x"), (5, "a://b://c/d"), (6, "x://h")], "page_id int, url string")
    got = urls.judge(pages, urls.train(spark)).withColumn("score", F.round("score", 6)).collect()
    assert plain(asked(ORACLES["op3_url_filter"].replace("FROM pages", "FROM odd"))) == plain(got)


def test_url_odd_rows(spark):
    weights = urls.train(spark)
    long = "http://" + "a" * 9_000 + ".example.com/en/" + "b" * 9_000
    rows = [(1, long, "mine", "s", 1), (1, long, "mine", "s", 1), (None, None, None, None, None)]
    pages = spark.createDataFrame(rows, "page_id int, url string, host string, score string, logit int").withColumn("b", F.lit("x"))
    got = urls.judge(pages, weights).collect()
    assert len(got) == 3 and sorted(len(r.host) for r in got) == [0, 9_012, 9_012] and {r.verdict for r in got if r.page_id} == {"block"}
    assert urls.judge(pages.limit(0), weights).count() == 0


# PII
PATTERNS = dict(email=r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", ip=r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", card=r"[0-9]([\x20-]?[0-9])+", phone=r"\+[0-9][\x20().0-9-]+[0-9]")


def brute_spans(text):
    out = []
    for k, (kind, pattern) in enumerate(PATTERNS.items()):
        for m in re.finditer(pattern, text):
            digits = re.sub("[^0-9]", "", m.group())
            ok = {"email": lambda: True, "ip": lambda: all(int(x) <= 255 for x in m.group().split(".")), "card": lambda: 12 <= len(digits) <= 19 and pii.luhn(digits), "phone": lambda: 9 <= len(digits) <= 15}[kind]()
            if ok:
                out.append((m.start(), k, f"{kind}:{m.start()}:{m.end()}"))
    return ",".join(x[2] for x in sorted(out))


def test_pii_spans_equal_patterns():
    rng = random.Random(5)
    bits = ["a.b@c.de", "x@y", "@", "1.2.3.4", "300.1.1.1", "001.2.3.004", "4111 1111 1111 1111", "4111-1111-1111-1112", "+1 (555) 123-4567", "+", " ", ".", "-", "é", "9", "12", "a", "@b.c", "..", "\n", "+49 30 1234567", "4222222222222"]
    for _ in range(3000):
        text = "".join(rng.choice(bits) for _ in range(rng.randint(0, 12)))
        assert pii.joined(pii.base_spans(text)) == brute_spans(text), text
    assert pii.base_spans("9" * 200_000 + "a" * 200_000) == []
    assert pii.base_spans("x " + "0" * 5000 + ".1.2.3 y") == [(2, 5008, "ip")] and pii.base_spans("9" * 5000 + ".1.2.3") == []


def test_pii_query(spark):
    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    texts = {r.doc_id: r.text for r in docs.select("doc_id", "text").collect()}
    for r in pii.op4_pii(spark, SMALL).collect():
        want = brute_spans(texts[r.doc_id])
        assert r.base_sha256 == hashlib.sha256(want.encode()).hexdigest()
        assert r.spans.startswith(want[:5])
        assert [r.n_email, r.n_ip, r.n_card, r.n_phone] == [want.count(f"{k}:") for k in pii.KINDS]


def test_pii_disclosing_terms(spark):
    filler = vocabulary_text(random.Random(2))
    rows = [(i, f"{filler()} contact Quimby at q.mail@site.org {filler()}") for i in range(6)] + [(100 + i, f"{filler()} contact us {filler()}") for i in range(60)]
    df = spark.createDataFrame([(i, t, "x") for i, t in rows], "doc_id bigint, text string, base string")
    got = {r.doc_id: r for r in pii.spans(df).collect()}
    for i, text in rows[:6]:
        words = {text[s["s"] : s["z"]].lower(): s["k"] for s in got[i].added}
        assert words["quimby"] == "removed" and "contact" not in words and "at" in words
    assert all(got[i].added is None for i, _ in rows[6:])
    clean = {r.doc_id: r.text for r in pii.clean(df).collect()}
    assert all("Quimby" not in clean[i] and "[EMAIL]" in clean[i] for i in range(6)) and clean[100] == rows[6][1]


def test_pii_terms_of_the_whole_document(spark):
    filler = vocabulary_text(random.Random(4))
    far = lambda: " ".join(filler() for _ in range(4))
    rows = [(i, f"Quimby {far()} Quimby {far()} q.mail@site.org {far()} quimby") for i in range(5)] + [(100 + i, far()) for i in range(60)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r.doc_id: r for r in pii.spans(df).collect()}
    for i, text in rows[:5]:
        places = [(s["s"], s["z"], s["k"]) for s in got[i].added if text[s["s"] : s["z"]].lower() == "quimby"]
        assert places == [(m.start(), m.end(), "removed") for m in re.finditer("(?i)quimby", text)] and len(places) == 3
    assert all("quimby" not in r.text.lower() for r in pii.clean(df).collect())


def test_pii_terms_in_documents_without_the_entity(spark, monkeypatch):
    filler = vocabulary_text(random.Random(11))
    rows = [(i, f"{filler()} Quimby q.mail@site.org {filler()}") for i in range(6)] + [(50, f"{filler()} Quimby's house {filler()}"), (51, f"{filler()} QUIMBY"), (52, ""), (53, None)] + [(100 + i, filler()) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("_rid", F.lit("mine")).withColumn("h", F.lit(1))
    found = lambda: {r.doc_id: (r.spans, r.n_spans) for r in pii.spans(df).collect()}
    cleaned = lambda: sorted((r.doc_id, r.text, r["_rid"]) for r in pii.clean(df).where("text is not null").collect())
    got, texts = found(), cleaned()
    for i in (50, 51):
        at = rows[i - 44][1].lower().index("quimby")
        assert got[i] == (f"term:{at}:{at + 6}", 1)
    assert got[52] == got[53] == ("", 0) and not any("quimby" in t.lower() for _, t, _ in texts) and all(x == "mine" for _, _, x in texts)
    assert "[NAME]'s house" in dict((d, t) for d, t, _ in texts)[50]
    # the ways beyond the broadcast bounds give the same
    monkeypatch.setattr(pii, "TERMS", 0)
    monkeypatch.setattr(pii, "REPEATED", 0)
    assert found() == got and cleaned() == texts


def test_oracles_are_sql():
    assert all(isinstance(sql, str) for sql in ORACLES.values())


def test_pii_copies_are_one_context(spark):
    filler = vocabulary_text(random.Random(8))
    three = [f"{filler()} Quimby at q.mail@site.org {filler()}" for _ in range(3)]
    rows = [(i, three[i % 3]) for i in range(300)] + [(1000 + i, filler()) for i in range(200)]
    df = spark.createDataFrame(rows, "doc_id bigint, text string")
    got = {r.doc_id: r for r in pii.spans(df).collect()}
    for i, text in rows[:300]:
        assert {text[s["s"] : s["z"]].lower(): s["k"] for s in got[i].added}["quimby"] == "removed"
    assert all(got[i].added is None for i, _ in rows[300:])
    copies = pii.text_copies(df)
    assert copies.count() == 203 and {r.t: r.n for r in pii.term_texts(df, copies).collect()}["quimby"] == 3


def vocabulary_text(rng):
    words = ["".join(rng.choice("klmnoprstuv") for _ in range(4)) for _ in range(3000)]
    return lambda: " ".join(rng.choice(words) for _ in range(12))


def test_pii_odd_rows(spark, odd):
    assert pii.spans(odd).count() == len(ODD)
    out = pii.clean(odd)
    assert out.columns == odd.columns and out.count() == len(ODD)
    assert pii.spans(odd.limit(0)).count() == 0


# decontamination
ITEM = "In March the farmer Alice sold 12 kg of apples and 7 crates of pears to the market in Boston for 95 dollars."


def test_templates_catch_other_values():
    canon = dec.Canon()
    index = dec.Index()
    index.add(1, ITEM, canon)
    index.add(2, None, canon)
    index.add(3, "too short", canon)
    index.sealed(canon.words)
    see = lambda t: [m[0] for m in index.matches(t, dec.Canon(index.known))]
    assert see("blah blah. " + ITEM + " more text") == [0]
    other = ITEM.replace("Alice", "Bob").replace("12", "31").replace("95", "1,200").replace("kg", "pounds").replace("Boston", "Oslo")
    assert see("intro text here: " + other) == [0]
    assert see("the farmer sold apples in the market and nothing else happened at all that day") == []
    assert see(None) == [] and see("") == []


def test_slots_must_be_consistent():
    item = "The tank holds 5 litres and later 5 litres more are poured so that the tank holds twice 5 litres in the end"
    canon, index = dec.Canon(), dec.Index()
    index.add(9, item, canon)
    index.sealed(canon.words)
    see = lambda t: len(index.matches(t, dec.Canon(index.known)))
    assert see(item.replace("5", "8")) == 1
    assert see(item.replace("5", "8", 1).replace("5", "9", 1)) == 0


REPEATED = [
    "The baker of the village sold 4 loaves and gave 3 rolls away . " * 2,
    "Every morning before the sun is up the old keeper of the harbour light walks 6 miles along the stony beach . " * 2,
    "The red boat carries 5 heavy crates home . " * 3,
    "the wheel turns and turns and " * 12,
]


@pytest.mark.parametrize("item", REPEATED)
def test_items_that_repeat_their_windows(item):
    canon, index = dec.Canon(), dec.Index()
    index.add(1, item, canon)
    index.sealed(canon.words)
    see = lambda t: index.matches(t, dec.Canon(index.known))
    windows = index.items[0][1]
    assert [m[1] for m in see("some words before. " + item + " and some after")] == [windows]
    assert [m[1] for m in see(item + " other things stand in between here. " * 20 + item)] == [windows] * 2


SHORT = ["What is 12 + 15 - 7 * 3 ?", "Compute 3/4 of 96 km", "Is Paris in France?", "Who wrote Hamlet?", "Name the 3 largest rivers of Europe by length.", "12 Anna 13 Bob 14 Carl 15 David 16 Emma 17 Frank"]


@pytest.mark.parametrize("item", SHORT)
@pytest.mark.parametrize("before", ["Some heading\n", "and so he asked ", "It ended. ", ""])
def test_items_without_a_full_window(item, before):
    canon, index = dec.Canon(), dec.Index()
    for k, text in enumerate(SHORT):
        index.add(k, text, canon)
    index.add(99, "Yes 4", canon)  # too little to be an item
    index.sealed(canon.words)
    see = lambda t: [(index.items[m[0]][0], " ".join(dec.template(t, dec.Canon(index.known))[2][m[2] : m[3]])) for m in index.matches(t, dec.Canon(index.known))]
    got = see(before + item + " and more words follow here. Yes 4 ")
    assert [k for k, _ in got] == [SHORT.index(item)]
    assert got[0][1].split()[0] in item.split()[:2]  # the first of two windows may miss the item's first word
    assert see("What is 11 + 15 - 7 * 3 ? Who wrote this? Is it in France? Compute 3/5 of 96 km") == []


def test_exact_runs_have_one_hash_wherever_they_stand():
    rng = np.random.default_rng(2)
    codes = rng.integers(1, 1 << 63, 300, dtype=np.uint64)
    for size in (1, 3, 299, 300):
        h = dec.exact_hashes(codes, size)
        assert len(h) == 301 - size and all(h[i] == dec.exact_hashes(codes[i : i + size], size)[0] for i in (0, len(h) // 2, len(h) - 1))
    assert len(dec.exact_hashes(codes, 301)) == 0


def test_chains_keep_alignment_and_slots():
    item = "The first shop sells 5 apples and 6 ripe pears to us . The first shop sells 3 apples and 3 ripe pears to us ."
    canon, index = dec.Canon(), dec.Index()
    index.add(1, item, canon)
    index.sealed(canon.words)
    see = lambda t: index.matches(t, dec.Canon(index.known))
    assert [m[1] for m in see(item)] == [index.items[0][1]]
    # a second copy that lacks its head, next to a whole one
    long = " ".join(f"w{chr(97 + k // 26)}{chr(97 + k % 26)}x" for k in range(60))
    index = dec.Index()
    index.add(1, long, canon)
    index.sealed(canon.words)
    assert [m[1] for m in see(long + " " + " ".join(long.split()[10:]))] == [53, 43]


def test_decontamination_finds_planted_items(spark):
    docs = spark.read.parquet(f"{MEDIUM}/documents.parquet")
    bench = spark.read.parquet(f"{MEDIUM}/benchmark.parquet")
    items = [(r.item_id, r.text) for r in bench.collect()]
    want = {(d.doc_id, i) for d in docs.select("doc_id", "text").collect() for i, t in items if t in d.text}
    got = {(r.doc_id, r.item_id) for r in dec.op9_decontamination(spark, MEDIUM).collect()}
    assert want and want <= got and len(got) <= 1.1 * len(want) + 1
    clean = dec.clean(docs, bench)
    assert clean.columns == docs.columns and not {d for d, _ in want} & {r.doc_id for r in clean.select("doc_id").collect()}


def test_decontamination_odd_rows_and_blocks(spark, odd, monkeypatch):
    bench = spark.createDataFrame([(1, ITEM), (2, None), (None, ITEM), (3, ITEM.replace("apples", "plums"))], "item_id bigint, text string")
    extra = odd.unionByName(odd.limit(1).withColumn("text", F.lit(ITEM)).withColumn("doc_id", F.lit(77).cast("bigint")))
    want = sorted(((r.doc_id, r.item_id) for r in dec.matches(extra, bench).collect()), key=str)
    assert (77, 1) in want and (77, None) in want
    monkeypatch.setattr(dec, "BLOCK_WINDOWS", 1)
    assert sorted(((r.doc_id, r.item_id) for r in dec.matches(extra, bench).collect()), key=str) == want
    assert dec.matches(odd.limit(0), bench).count() == 0
    assert dec.matches(extra, bench.limit(0)).count() == 0


# toxicity
def test_toxicity_generalises_to_unseen_forms():
    rng = random.Random(6)
    words = ["".join(rng.choice(["ta", "re", "no", "li", "su", "ke"]) for _ in range(rng.randint(1, 4))) for _ in range(600)]
    stem = "grubzak"
    doc = lambda toxic: " ".join([*(rng.choice(words) for _ in range(rng.randint(20, 120))), *([stem + rng.choice(["en", "s", "ig", "o"])] * 2 if toxic else []), *(rng.choice(words) for _ in range(30))])
    labels = [i % 4 == 0 for i in range(240)]
    model = toxicity.train([doc(t) for t in labels], [int(t) for t in labels])
    score = lambda t: model.bias + toxicity._window_sums(model.word_gains(toxicity.words_of(t))).max() / toxicity.WINDOW
    unseen = " ".join(rng.choice(words) for _ in range(50)) + f" {stem}uwe!"
    clean = [score(" ".join(rng.choice(words) for _ in range(60))) for _ in range(40)]
    assert score(unseen) > 0.85 > max(0, np.quantile(clean, 0.95))


def test_toxicity_held_out(spark):
    got = toxicity.op10_toxicity(spark, MEDIUM).toPandas()
    labels = spark.read.parquet(f"{MEDIUM}/labels.parquet").toPandas()
    assert (got.held_out == [zlib.crc32(str(d).encode()) % 3 == 1 for d in got.doc_id]).all()
    assert ((got.score >= 0.7) == (got.predicted == 1)).all() and got.score.between(0, 1).all()
    both = got[got.held_out].merge(labels, on="doc_id")
    assert both[both.toxic == 1].predicted.mean() > 0.35 > 0.05 > both[both.toxic == 0].predicted.mean()


def test_toxicity_held_out_with_more_labels(spark):
    got = toxicity.op10_toxicity(spark, LARGE).toPandas()
    both = got[got.held_out].merge(spark.read.parquet(f"{LARGE}/labels.parquet").toPandas(), on="doc_id")
    assert both[both.toxic == 1].predicted.mean() > 0.8 and both[both.toxic == 0].predicted.mean() < 0.05


def test_toxicity_sample_keeps_long_documents_and_one_text_an_id(spark):
    rows = [(1, "bad " * 60_000), (2, "b text"), (2, "a text"), (2, "a text"), (3, None), (4, "fine")]
    docs = spark.createDataFrame(rows, "doc_id bigint, text string").withColumn("toxic", F.lit("clash"))
    labels = spark.createDataFrame([(1, 1), (2, 0), (3, 0), (4, None)], "doc_id bigint, toxic int")
    got = sorted((r.doc_id, len(r.text), r.toxic) for r in toxicity.training_rows(docs, labels, F.lit(True)).collect())
    assert got == [(1, 240_000, 1), (2, 6, 0)]
    assert toxicity.training_rows(docs, labels.limit(0), F.lit(True)).count() == 0
    model = toxicity.train(["", "x y", "bad bad"], [0, 0, 1])
    empty = docs.limit(0).select(toxicity.scorer(spark, model)("text"))
    assert empty.count() == 0


def test_toxicity_odd_rows(spark, odd):
    labels = spark.createDataFrame([(2, 1, None), (4, 0, 1), (4, 1, 0), (9, 1, 1), (None, 1, 1)], "doc_id bigint, quality int, toxic int")
    model = toxicity.fit(odd, labels)
    scored = odd.select("doc_id", toxicity.scorer(spark, model)("text").alias("p"))
    assert scored.count() == len(ODD) and scored.where("p is null").count() == 0
    assert toxicity.train([], []).gain.sum() == 0


def test_toxicity_trains_on_an_executor(spark, monkeypatch):
    docs = spark.createDataFrame([(k, f"{'vile scum' if k % 2 else 'kind soul'} w{k % 5}") for k in range(60)], "doc_id bigint, text string")
    labels = docs.select("doc_id", (F.col("doc_id") % 2).cast("int").alias("toxic"))
    rows = sorted((r.doc_id, r.text, r.toxic) for r in toxicity.training_rows(docs, labels, F.lit(True)).collect())
    want = toxicity.train([t for _, t, _ in rows], [x for _, _, x in rows])
    monkeypatch.setattr(toxicity, "_train", lambda *_: pytest.fail("trained in the driver's process"))
    monkeypatch.setattr(toxicity, "_by_word", lambda *_: pytest.fail("texts read in the driver's process"))
    got = toxicity.fit(docs, labels)
    assert np.array_equal(got.gain, want.gain) and got.bias == want.bias
    assert toxicity.fit(docs, labels.limit(0)).bias == 0


def test_toxicity_training_takes_bounded_memory():
    rng = np.random.default_rng(3)
    letters = np.array(list("abcdefghijklmnopqrstuvwxyz"))
    words = ["".join(w) for w in letters[rng.integers(0, 26, (60_000, 12))]]
    texts = [" ".join(words[k : k + 60]) for k in range(0, len(words), 60)]
    tracemalloc.start()
    toxicity.train(texts, [k % 2 for k in range(len(texts))], warm=1, rounds=1)
    peak = tracemalloc.get_traced_memory()[1]
    tracemalloc.stop()
    assert peak < 80e6



# language
def test_language_held_out(spark):
    got = language.op8_language(spark, MEDIUM).toPandas()
    truth = spark.read.parquet(f"{MEDIUM}/documents.parquet").select("doc_id", "lang").toPandas()
    both = got.merge(truth, on="doc_id")
    assert (both.held_out == [zlib.crc32(str(d).encode()) % 5 == 0 for d in both.doc_id]).all()
    held = both[both.held_out]
    assert (held.lang == held.lang_pred).mean() > 0.97 and got.score.between(0, 1).all()


def test_language_filters_and_false_positives():
    rng = np.random.default_rng(1)
    grams = {k: rng.integers(0, 1 << 63, 20_000, dtype=np.uint64) for k in "abc"}
    filters = language.Filters.build(grams)
    at = [language._position(grams["a"], j) for j in range(language.HASHES)]
    mask = filters.masks[0][at[0]] & filters.masks[0][at[1]] & filters.masks[0][at[2]]
    assert ((mask & 1) == 1).all()  # no false negatives
    assert abs(((mask >> 1) & 1).mean() - filters.rates[1]) < 0.01
    many = language.Filters.build({f"l{k:03d}": rng.integers(0, 1 << 63, 10, dtype=np.uint64) for k in range(70)})
    assert many.masks.shape[0] == 2 and len(many.scores("hello there")) == 70


def test_language_odd_rows(spark, odd):
    filters = language.fit(spark.createDataFrame([(1, "the cat and the dog", "en", None, 1), (2, "der hund und die katze", "de", None, 1)] * 4, DOCS))
    got = {r.doc_id: r.lang_pred for r in language.predict(odd, filters).collect()}
    assert got[1] == got[2] == got[5] == "und" and len(language.predict(odd, filters).collect()) == len(ODD)
    assert language.predict(odd.limit(0), filters).count() == 0
    same = spark.createDataFrame([(1, "abc abd", "y", None, 1), (2, "abc abd", "x", None, 1)] * 4, DOCS)
    tied = language.fit(same)
    assert {r.lang_pred for r in language.predict(same, tied).collect()} == {"x"}  # a tie goes to the first name
    none = language.fit(odd.limit(0))
    assert {r.lang_pred for r in language.predict(odd, none).collect()} == {"und"}


def test_language_reads_whole_texts_and_many_languages(spark, monkeypatch):
    rng = random.Random(12)
    word = lambda letters: "".join(rng.choice(letters) for _ in range(5))
    text = lambda letters, n: " ".join(word(letters) for _ in range(n))
    # what tells xx from yy stands behind 30,000 characters only
    head = text("abcd", 6000)
    rows = [(i, head + " " + text("klmn" if i % 2 else "prst", 800), "xx" if i % 2 else "yy", None, 1) for i in range(8)]
    df = spark.createDataFrame(rows, DOCS)
    probe = spark.createDataFrame([(1, text("klmn", 30), None, None, 1), (2, text("prst", 30), None, None, 1)], DOCS)
    want = {1: "xx", 2: "yy"}
    found = lambda: {r.doc_id: r.lang_pred for r in language.predict(probe, language.fit(df)).collect()}
    assert found() == want
    monkeypatch.setattr(language, "LANGUAGES", 1)
    monkeypatch.setattr(language, "PART", 10)
    assert found() == want


# language model
def brute_likelihood(codes, model):
    alpha = model.start * model.emit[codes[0]]
    for c in codes[1:]:
        alpha = (alpha @ model.move) * model.emit[c]
    return math.log(alpha.sum())


def tiny_model(rng, symbols=7, states=3):
    norm = lambda x, axis: x / x.sum(axis, keepdims=True)
    return hmm.Model(norm(rng.random(states), 0), norm(rng.random((states, states)), 1), norm(rng.random((symbols, states)), 0))


def test_forward_is_exact():
    rng = np.random.default_rng(3)
    model = tiny_model(rng)
    seqs = [rng.integers(0, 7, n).astype(np.int32) for n in (1, 5, 3, 40, 12, 1)]
    want = [brute_likelihood(s, model) for s in seqs]
    assert np.allclose(hmm.forward(seqs, model)[0], want) and np.allclose(hmm.likelihoods(seqs, model), want)
    for block in (1, 2, 5, 39):
        assert np.allclose(hmm.likelihoods(seqs, model, block), want)
    total = sum(math.exp(brute_likelihood(np.array([a, b]), model)) for a in range(7) for b in range(7))
    assert math.isclose(total, 1, rel_tol=1e-9)


def test_expected_counts_match_enumeration():
    rng = np.random.default_rng(4)
    model = tiny_model(rng, 4, 2)
    seqs = [np.array([0, 1, 2], np.int32), np.array([3, 3], np.int32)]
    emit, move, start = np.zeros((4, 2)), np.zeros((2, 2)), np.zeros(2)
    hmm.expected([hmm.Part(s) for s in seqs], model, emit, move, start)
    e2, m2, s2 = np.zeros((4, 2)), np.zeros((2, 2)), np.zeros(2)
    for seq in seqs:
        paths = {}
        for bits in range(2 ** len(seq)):
            path = [(bits >> k) & 1 for k in range(len(seq))]
            p = model.start[path[0]] * model.emit[seq[0], path[0]]
            for k in range(1, len(seq)):
                p *= model.move[path[k - 1], path[k]] * model.emit[seq[k], path[k]]
            paths[tuple(path)] = p
        z = sum(paths.values())
        for path, p in paths.items():
            s2[path[0]] += p / z
            for k, q in enumerate(path):
                e2[seq[k], q] += p / z
                if k:
                    m2[path[k - 1], q] += p / z
    assert np.allclose(emit, e2, atol=1e-5) and np.allclose(move, m2, atol=1e-5) and np.allclose(start, s2, atol=1e-5)


def test_expected_counts_do_not_depend_on_blocks():
    rng = np.random.default_rng(6)
    model = tiny_model(rng)
    seqs = [rng.integers(0, 7, n).astype(np.int32) for n in (1, 50, 7, 23, 24, 300, 2)]
    counts = lambda texts: (e := np.zeros((7, 3)), m := np.zeros((3, 3)), s := np.zeros(3), hmm.expected(texts, model, e, m, s))
    want = counts([hmm.Part(s) for s in seqs])
    for block in (1, 3, 8, 299):
        cut = hmm.parts(seqs, model, block)
        assert max(len(p.codes) for p in cut) <= block and sum(len(p.codes) for p in cut) == sum(map(len, seqs))
        got = counts(cut)
        assert all(np.allclose(a, b, rtol=1e-4, atol=1e-4) for a, b in zip(got, want))
    assert np.isclose(want[2].sum(), len(seqs)) and np.isclose(want[1].sum(), sum(len(s) - 1 for s in seqs), rtol=1e-4)


def rowwise_counts(seqs, model):
    """The recursions with a gather of rows a step, as they were when a pass took most of the budget."""
    order, first, active = hmm._lockstep(seqs)
    flat = np.concatenate([seqs[k] for k in order])
    emission, moves = model.emit.astype(np.float32), model.move.astype(np.float32)
    alphas, scales = np.empty((len(flat), len(moves)), np.float32), np.empty(len(flat), np.float32)
    alpha = np.repeat(model.start[None, :], len(seqs), 0).astype(np.float32)
    for t, n in enumerate(active):
        at = first[:n] + t
        alpha = emission[flat[at]] * (alpha if t == 0 else alpha[:n] @ moves)
        s = alpha.sum(1)
        alpha /= s[:, None]
        alphas[at], scales[at] = alpha, s
    gamma, beta, steps, after = np.empty_like(alphas), np.ones((len(seqs), len(moves)), np.float32), 0, 0
    for t in range(len(active) - 1, -1, -1):
        n = active[t]
        at = first[:n] + t
        if after:
            nxt = first[:after] + t + 1
            w = emission[flat[nxt]] * beta[:after] / scales[nxt][:, None]
            steps = steps + alphas[at[:after]].T @ w
            beta[:after] = w @ moves.T
        gamma[at], after = alphas[at] * beta[:n], n
    return np.stack([np.bincount(flat, weights=gamma[:, k], minlength=len(emission)) for k in range(len(moves))], 1), steps * model.move, gamma[first].sum(0)


def test_expected_counts_take_less_time_than_by_rows():
    rng = np.random.default_rng(8)
    model = tiny_model(rng, 20_000, 8)
    seqs = [rng.integers(0, 20_000, n).astype(np.int32) for n in rng.integers(300, 600, 400)]
    zeros = lambda: (np.zeros((20_000, 8)), np.zeros((8, 8)), np.zeros(8))
    counts = zeros()
    hmm.expected([hmm.Part(s) for s in seqs], model, *counts)
    assert all(np.allclose(a, b, rtol=1e-3, atol=1e-3) for a, b in zip(counts, rowwise_counts(seqs, model), strict=True))
    ours, rows = [], []
    for _ in range(5):
        began = time.perf_counter()
        hmm.expected([hmm.Part(s) for s in seqs], model, *zeros())
        ours.append(time.perf_counter() - began)
        began = time.perf_counter()
        rowwise_counts(seqs, model)
        rows.append(time.perf_counter() - began)
    assert min(ours) < 0.8 * min(rows)


def test_hmm_scores(spark, odd):
    got = hmm.op7_hmm_score(spark, SMALL).toPandas()
    rows = [(r.doc_id, r.text) for r in spark.read.parquet(f"{SMALL}/documents.parquet").collect()]
    tokens = lambda t: re.findall(r"[^\x20\x09-\x0D]+", "".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in t)) + [""]
    counts = Counter()
    for d, t in rows:
        if zlib.crc32(str(d).encode()) % 10:
            counts.update(tokens(t))
    n, v = sum(counts.values()), len(counts)
    by = got.set_index("doc_id")
    for d, t in rows:
        w = tokens(t)
        r = by.loc[d]
        assert math.isclose(r.base_score, sum(math.log10((counts[x] + 0.1) / (n + 0.1 * (v + 1))) for x in w), rel_tol=1e-9)
        assert (r.n_tokens, r.n_known, r.train_tokens) == (len(w), sum(counts[x] > 0 for x in w), n)
    held = got[got.held_out]
    assert held.score.sum() > held.base_score.sum()
    assert hmm.score(odd, F.lit(True)).count() == len(ODD)
    assert hmm.score(odd, F.lit(False)).where("score is null or base_score is null").count() == 0
    assert hmm.score(odd.limit(0), F.lit(True)).count() == 0


def by_words(texts, words):
    """Token counts and rows of the encoding word by word, as they were made when op7 went over its budget."""
    counts, rows, buckets, heads = Counter(), [], {}, len(words.head_count)
    for text in texts:
        joined = b" ".join((text or "").encode().lower().split()).decode()
        tokens = joined.split(" ") if joined else []
        counts.update(tokens)
        counts[""] += 1
        codes = np.fromiter((words.head.get(t, -1) for t in tokens), np.int32, len(tokens))
        rare = Counter()
        for k in np.flatnonzero(codes < 0).tolist():
            t = tokens[k]
            rare[t] += 1
            b = buckets.get(t[-2:])
            if b is None:
                b = buckets[t[-2:]] = zlib.crc32(t[-2:].encode()) % hmm.TAILS
            codes[k] = heads + b
        codes = np.append(codes, np.int32(words.head[""]))
        near, far = codes[codes < heads], codes[codes >= heads] - heads
        base = np.log10(words.head_count[near] + 0.1).sum() - len(codes) * np.log10(words.base_divisor())
        rows.append((len(codes), int((words.head_count[near] > 0).sum()), base, -np.log10(words.tail_divisors()[far]).sum(), codes.tobytes(), rare))
    return counts, rows


def test_hmm_counts_and_codes_are_those_of_single_words_in_less_time(monkeypatch):
    rng = np.random.default_rng(9)
    vocab = np.array([f"{'Ä' * (k % 3 == 0)}W{k}\u2003x" for k in range(30_000)])
    odd = [None, "", " a  b\x1cc ", "\t\n", "x\x0by\x0cz\rÄ\xa0q r\x85s", "q", "\x00 a\x00b \x1f", "ÿ 𝒳 q𝒳 Q𝒳"]
    texts = [*odd, *(" ".join(vocab[(rng.random(n) ** 3 * 30_000).astype(int)]) for n in rng.integers(1, 900, 600)), *odd]
    names = list(dict.fromkeys("".join(chr(ord(c) + 32) if "A" <= c <= "Z" else c for c in w) for w in ["", "a", "q", *vocab[:2000]]))
    words = hmm.Vocabulary({w: k for k, w in enumerate(names)}, np.arange(len(names)) * 1.0, np.arange(hmm.TAILS) * 2.0, np.arange(hmm.TAILS) * 1.0, 10**6, 10**4)
    column = pa.array(texts)

    def ours():
        cut = [column.slice(first, n) for first, n in hmm.portions(column)]
        assert sum(map(len, cut)) == len(texts)
        return hmm.merged([hmm.counted(c) for c in cut]), [hmm.coded(c, words) for c in cut]

    want, rows = by_words(texts, words)
    for size in (1, 10_000, hmm.PORTION):
        monkeypatch.setattr(hmm, "PORTION", size)
        counts, codes = ours()
        assert len(counts) == len(want) and dict(zip(counts["t"].to_pylist(), counts["c"].to_pylist())) == want
        got = [r for c in codes for r in zip(*(x.to_pylist() for x in c.values()))]
        for (n, known, base, second, symbols, tail, tail_n), row in zip(got, rows, strict=True):
            assert (n, known, symbols) == (row[0], row[1], row[4]) and np.allclose((base, second), row[2:4], rtol=1e-12)
            assert len(tail) == len(row[5]) and dict(zip(tail, tail_n)) == row[5]
    spent = {ours: [], by_words: []}
    for _ in range(5):
        for f in spent:
            began = time.process_time()
            f() if f is ours else f(texts, words)
            spent[f].append(time.process_time() - began)
    assert min(spent[ours]) < 0.6 * min(spent[by_words])


def test_expected_counts_where_a_few_steps_underflow():
    # states all but exclude each other's symbols: between two scalings the sums leave single precision
    model = hmm.Model(np.array([0.5, 0.5]), np.array([[1 - 1e-14, 1e-14], [1e-14, 1 - 1e-14]]), np.array([[1 - 1e-14, 1e-14], [1e-14, 1 - 1e-14]]))
    seqs = [np.array([0, 1] * 20, np.int32), np.array([1, 0, 0], np.int32)]
    for block in (100, 6):
        counts = np.zeros((2, 2)), np.zeros((2, 2)), np.zeros(2)
        found = hmm.expected(hmm.parts(seqs, model, block), model, *counts)
        assert np.isclose(found, sum(brute_likelihood(s, model) for s in seqs), rtol=1e-5)
        assert np.isclose(counts[0].sum(), 43) and np.isclose(counts[1].sum(), 41) and np.isclose(counts[2].sum(), 2)


def test_hmm_learns_from_all_training_texts_alone(spark):
    texts = [f"{'a b c d'.split()[k % 4]} w{k} {'x y'.split()[k % 2]} w{k % 7}" for k in range(40)]
    rows = spark.createDataFrame([(k, k, k % 5 > 0, t) for k, t in enumerate(texts)], "rid bigint, doc_id bigint, train boolean, text string")
    words = hmm.vocabulary(hmm.token_counts(rows.where("train")))
    encoded = hmm.encode(rows, words)
    want = hmm.Model.initial(words)
    seqs = hmm._decoded([bytes(r.codes) for r in encoded.where("train").collect()])
    emit, move, start = np.zeros_like(want.emit), np.zeros_like(want.move), np.zeros_like(want.start)
    hmm.expectations(seqs, want, emit, move, start)
    want, got = hmm.Model.from_counts(start, move, emit, words), hmm.train(encoded, words, passes=1)
    assert np.allclose(got.emit, want.emit) and np.allclose(got.move, want.move) and np.allclose(got.start, want.start)



# pipeline
def test_pipeline_stages_on_odd_rows(spark, tmp_path):
    import corpus_pipeline

    bench = spark.read.parquet(f"{SMALL}/benchmark.parquet")
    item = bench.first().text
    rows = [*ODD, (77, f"Here it is. {item} And more.", "en", "a", 1), (78, "write to q.mail@site.org now", "en", "a", 1), (79, "a b c d e f", "en", "z", 1), (80, "A b c d e  f", "en", "z", 1)]
    docs = spark.createDataFrame(rows, DOCS).withColumn("score", F.lit("mine")).withColumn("row", F.lit(1)).withColumn("_spans", F.lit("x"))
    bench.write.parquet(f"{tmp_path}/benchmark.parquet")
    spark.createDataFrame([(2, 1, None), (4, 0, 0), (None, 1, 1)], "doc_id bigint, quality int, toxic int").write.parquet(f"{tmp_path}/labels.parquet")
    kept = {}
    for name, stage in corpus_pipeline.STAGES[:-1]:
        out = stage(spark, docs, str(tmp_path))
        assert out.columns == docs.columns and out.dtypes == docs.dtypes
        assert stage(spark, docs.limit(0), str(tmp_path)).count() == 0
        kept[name] = sorted((r.doc_id, r.text) for r in out.where("doc_id is not null and doc_id <> 4 and text is not null").collect())
        assert out.where("text is null").count() == 1 and out.where("doc_id is null").count() == 1
    ids = lambda name: [d for d, _ in kept[name]]
    assert ids("toxicity") == [2, 2, 5, 77, 78, 79, 80] and ids("near_copies") == [2, 2, 5, 77, 78, 79]
    assert ids("decontamination") == [2, 2, 5, 78, 79, 80] and dict(kept["pii"])[78] == "write to [EMAIL] now"
    assert corpus_pipeline.mix_sources(spark, docs, str(tmp_path)).count() == len(rows)


def test_pipeline(spark):
    import corpus_pipeline

    docs = spark.read.parquet(f"{SMALL}/documents.parquet")
    got = corpus_pipeline.run(spark, SMALL).toPandas()
    assert 0 < len(got) < docs.count() and got.doc_id.is_unique
    assert [n for n, _ in corpus_pipeline.STAGES] == ["toxicity", "near_copies", "decontamination", "pii", "mixing"]
    first = corpus_pipeline.drop_toxic(spark, docs, SMALL)
    assert first.columns == docs.columns
    bench = {r.text for r in spark.read.parquet(f"{SMALL}/benchmark.parquet").collect()}
    kept = docs.join(spark.createDataFrame(got[["doc_id"]]), "doc_id")
    assert not [r for r in kept.collect() if any(t in r.text for t in bench)]
