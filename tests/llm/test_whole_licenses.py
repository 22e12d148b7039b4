"""Every string that a rule matches passes the gates before it."""

import re
from itertools import product

from pyspark.sql import functions as F

from icebergcube.llm import licenses

DOCS = "doc_id long, text string"


def docs_of(spark, texts):
    return spark.createDataFrame(list(enumerate(texts)), DOCS)


def samples(tree):
    """Strings of a parsed pattern: every branch, every repeat at its least and once more."""
    out = [""]
    for op, arg in tree:
        kind = str(op)
        if kind == "LITERAL":
            more = [chr(arg)]
        elif kind == "IN":
            more = [chr(v) if str(o) == "LITERAL" else chr(v[0]) if str(o) == "RANGE" else "a" for o, v in arg[:1]]
        elif kind == "BRANCH":
            more = [x for b in arg[1] for x in samples(b)]
        elif kind == "SUBPATTERN":
            more = samples(arg[3])
        elif kind == "MAX_REPEAT":
            one = samples(arg[2])
            more = [x * n for n in {arg[0], min(arg[0] + 1, arg[1])} for x in one]
        else:
            assert kind in ("ASSERT", "AT"), kind
            continue
        out = [a + b for a, b in product(out, dict.fromkeys(more))]
    return out


def test_license_gates_follow_from_rules():
    parser = re._parser
    for family, keyword, pattern, label, _ in licenses.signatures():
        assert " " not in family
        for s in samples(parser.parse(pattern)):
            assert re.fullmatch(pattern, s) and family in s and keyword in s, (family, keyword, s)


def test_license_alternatives_found(spark):
    want = {"licensed under the Expat License": "mit", "Zero-clause BSD": "0bsd", "the PSF license": "psf-2.0", "Microsoft Public License": "ms-pl", "ASL 2.0": "apache", "copyleft": "copyleft", "provided 'as is' without express": "no-warranty"}
    got = {r.doc_id: r.labels.split(",") for r in licenses.digest_columns(docs_of(spark, list(want))).collect()}
    assert all(label in got[k] for k, label in enumerate(want.values())), got


def test_license_detections_by_brute_force(spark):
    """All rules without their gates, by Python's matcher; then suppression, pair by pair."""
    rules = [(re.compile(pattern), label, priority) for _, _, pattern, label, priority in licenses.signatures()]
    made = ["Licensed under CC BY-NC 4.0. GNU Lesser General Public License version 2.1 or later", "MIT License; Apache License, Version 2.0; BSD 3-Clause", "GPL v3 gpl licensed GNU GPL 2.0 or later", "Copyright (c) 2019 2020 x. All rights reserved. Provided 'as is' without warranty of any kind"]
    docs = docs_of(spark, made).unionByName(spark.read.parquet("/root/testdata/sf0.001/documents.parquet").select((F.col("doc_id") + 100).alias("doc_id"), "text"))
    texts = {r.doc_id: r.text or "" for r in docs.collect()}
    for r in licenses.scan(docs).collect():
        words = re.findall(licenses.WORD, texts[r.doc_id].lower())
        joined = "".join(f" {w}" for w in words)
        found = []
        for rule, label, priority in rules:
            for m in rule.finditer(joined):
                first = joined[: m.start()].count(" ")
                found.append((first, first + m.group().count(" "), priority, label))
        kept = [d for d in found if not any(e[0] <= d[0] and e[1] >= d[1] and (e[2] > d[2] or (e[2] == d[2] and e[1] - e[0] > d[1] - d[0])) for e in found)]
        assert sorted((d.first, d.end, d.priority, d.label) for d in r.kept) == sorted(kept), texts[r.doc_id][:200]
