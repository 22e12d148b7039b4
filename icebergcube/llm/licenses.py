"""License scans: ordered signature rules behind a keyword gate (JVM expressions only)."""

from __future__ import annotations

from itertools import product

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: What separates words once A-Z are lower case, and the base phrases with their labels.
WORD = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BASE = (("cc by", "cc-by"), ("general public license", "gpl"), ("all rights reserved", "reserved"))
LATER = "(?: or (?:any )?later(?: version)?| or newer| and later)"


def signatures() -> list[tuple[str, str, str, str, int]]:
    """(family keyword, rule keyword, pattern over ' w0 w1 ...', label, priority), highest priority first.

    Every match of a pattern contains both keywords; a family keyword lies within one word, for it is sought in raw text too.
    A pattern takes the blank before its first word and ends before a blank or the end. Priorities: 90
    machine-readable tags, 80 exact versions, 60 names, 40 grant texts, 20 notices.
    """
    out: list[tuple[str, str, str, str, int]] = []

    def add(family: str, keyword: str, pattern: str, label: str, priority: int) -> None:
        out.append((family, keyword, f" (?:{pattern})(?= |$)", label, priority))

    ver = lambda v: v.replace(".", " ")
    tail = lambda v: f"(?:version |v |ver )?v?{ver(v)}" + ("(?: 0)?" if "." not in v else "")
    tags = ["apache 2 0", "mit", "bsd 2 clause", "bsd 3 clause", "isc", "zlib", "mpl 2 0", "epl 1 0", "epl 2 0", "cddl 1 0", "unlicense", "wtfpl", "bsl 1 0", "0bsd", "artistic 2 0", "cc0 1 0", "ofl 1 1", "ncsa", "postgresql", "python 2 0", "php 3 01", "ruby", "x11", "eupl 1 2", "osl 3 0", "afl 3 0", "mit 0", "bsd 4 clause"]
    tags += [f"{n} {ver(v)} {s}" for (n, vs) in (("gpl", ("1.0", "2.0", "3.0")), ("lgpl", ("2.0", "2.1", "3.0")), ("agpl", ("1.0", "3.0")), ("gfdl", ("1.1", "1.2", "1.3"))) for v in vs for s in ("only", "or later")]
    for t in tags:
        add("spdx", "spdx license identifier", f"spdx license identifier {t}", t.replace(" ", "-"), 90)
    for (name, short), versions in ((("general public license", "gpl"), ("1", "2", "3")), (("(?:lesser|library) general public license", "lgpl"), ("2", "2.1", "3")), (("affero general public license", "agpl"), ("1", "3")), (("free documentation license", "gfdl"), ("1.1", "1.2", "1.3"))):
        words = name.rpartition(") ")[2] if ")" in name else name
        for v in versions:
            add("license", words, f"(?:gnu )?{name} (?:as published by the free software foundation )?(?:either )?{tail(v)}", f"{short}-{v}", 80)
            add("license", words, f"(?:gnu )?{name} (?:either )?{tail(v)}(?: of the license)?{LATER}", f"{short}-{v}-or-later", 85)
            add(short, short, f"(?:gnu )?{short} {tail(v)}", f"{short}-{v}", 80)
            add(short, short, f"(?:gnu )?{short} {tail(v)}{LATER}", f"{short}-{v}-or-later", 85)
        add("license", words, f"gnu {name}", short, 60)
        add(short, short, f"gnu {short}|{short} licensed?", short, 60)
    terms = {"": "", "noncommercial": "nc", "sharealike": "sa", "noderivatives": "nd", "noncommercial sharealike": "nc sa", "noncommercial noderivatives": "nc nd"}
    spell = lambda t: t.replace("noncommercial", "non ?commercial").replace("sharealike", "share ?alike").replace("noderivatives", "no ?deriv(?:ative)?s?(?: works)?")
    for (long, short), v in product(terms.items(), ("1.0", "2.0", "2.5", "3.0", "4.0", "")):
        end, label = (f" {tail(v)}" if v else ""), "-".join(["cc", "by", *short.split(), *([v] if v else [])])
        add("cc", "cc by", f"cc by{' ' + short if short else ''}{end}", label, 80 if v else 60)
        add("creative", "creative commons attribution", f"creative commons attribution{' ' + spell(long) if long else ''}{end if not v else f' (?:international |generic |unported )?(?:license )?{tail(v)}'}(?: international| unported| generic)?(?: license)?", label, 80 if v else 60)
    named = {
        "apache": [("apache license", f"apache license (?:version )?v?{ver(v)}", f"apache-{v}", 80) for v in ("1.0", "1.1", "2.0")] + [("apache", "apache(?: software)? licensed?|apache 2 0", "apache", 60), ("apache", "www apache org licenses license 2 0", "apache-2.0", 80)],
        "asl": [("asl 2 0", "asl 2 0", "apache", 60)],
        "expat": [("expat license", "expat license", "mit", 60)],
        "mit": [("mit license", "(?:the )?mit licensed?", "mit", 60), ("mit", "licensed under (?:the )?(?:terms of the )?mit", "mit", 60), ("mit no attribution", "mit no attribution(?: license)?", "mit-0", 80)],
        "bsd": [("bsd", f"(?:the )?(?:new |modified |simplified |revised )?bsd {n} clause(?: license)?|{n} clause bsd(?: license)?|{w} clause bsd(?: license)?", f"bsd-{n}-clause", 80) for n, w in ((1, "one"), (2, "two"), (3, "three"), (4, "four"))] + [("bsd", "simplified bsd license|freebsd license", "bsd-2-clause", 70), ("bsd", "(?:new|modified|revised) bsd license", "bsd-3-clause", 70), ("bsd", "bsd(?: style)? licensed?", "bsd", 60), ("0bsd", "0bsd", "0bsd", 80), ("zero clause bsd", "zero clause bsd", "0bsd", 80)],
        "mozilla": [("mozilla public license", f"mozilla public license {tail(v)}", f"mpl-{v}", 80) for v in ("1.0", "1.1", "2.0")] + [("mozilla public license", "mozilla public license", "mpl", 60)],
        "mpl": [("mpl", f"mpl {tail(v)}", f"mpl-{v}", 80) for v in ("1.0", "1.1", "2.0")],
        "eclipse": [("eclipse public license", f"eclipse public license(?: {tail(v)})", f"epl-{v}", 80) for v in ("1.0", "2.0")] + [("eclipse", "eclipse (?:public|distribution) license", "epl", 60)],
        "common": [("common development", f"common development and distribution license(?: {tail(v)})", f"cddl-{v}", 80) for v in ("1.0", "1.1")] + [("common public license", "common public license(?: version)?(?: 1 0)?", "cpl-1.0", 70)],
        "european": [("european union public", f"european union public licen[cs]e {tail(v)}", f"eupl-{v}", 80) for v in ("1.0", "1.1", "1.2")] + [("european union public", "european union public licen[cs]e", "eupl", 60)],
        "artistic": [("artistic license", f"artistic license {tail(v)}", f"artistic-{v}", 80) for v in ("1.0", "2.0")] + [("artistic license", "artistic license", "artistic", 60)],
        "academic": [("academic free license", f"academic free license {tail(v)}", f"afl-{v}", 80) for v in ("1.1", "1.2", "2.0", "2.1", "3.0")],
        "open": [("open software license", f"open software license {tail(v)}", f"osl-{v}", 80) for v in ("1.0", "1.1", "2.0", "2.1", "3.0")] + [("open database license", "open database license(?: v?1 0)?", "odbl-1.0", 70), ("open data commons", "open data commons (?:attribution|by)(?: license)?", "odc-by", 70), ("sil open font", "sil open font license(?: version)?(?: 1 [01])?", "ofl", 70), ("open government licen", "open government licen[cs]e(?: v?[123] 0)?", "ogl", 70)],
        "licen": [("zlib", "zlib(?: libpng)? license", "zlib", 60), ("isc", "isc licensed?", "isc", 60), ("boost", "boost software license(?: version)?(?: 1 0)?", "bsl-1.0", 70), ("python software foundation", "python software foundation license(?: version 2)?", "psf-2.0", 70), ("psf license", "psf license", "psf-2.0", 70), ("php", "php license(?: version)?(?: 3 0?1?)?", "php", 70), ("postgresql", "postgresql licen[cs]e", "postgresql", 70), ("ncsa", "university of illinois ncsa open source license|ncsa license", "ncsa", 70), ("x11", "x11 license", "x11", 60), ("w3c", "w3c software(?: notice and)? license", "w3c", 60), ("microsoft public", "microsoft public license", "ms-pl", 60), ("ms pl", "ms pl license", "ms-pl", 60), ("business source", "business source license(?: 1 1)?", "busl-1.1", 70), ("server side public", "server side public license", "sspl", 70), ("elastic", "elastic license(?: 2 0)?", "elastic", 60), ("commons clause", "commons clause license condition", "commons-clause", 60), ("unlicense", "the unlicense|unlicensed? into the public domain", "unlicense", 60), ("do what", "do what the f\\w* you want to public license", "wtfpl", 70), ("proprietary", "proprietary licen[cs]e|licensed proprietary", "proprietary", 60), ("royalty free", "royalty free licen[cs]e", "royalty-free", 40), ("end user", "end user licen[cs]e agreement", "eula", 60), ("licensed under", "(?:is |are )?licensed under(?: the)?", "grant", 20), ("released under", "released under(?: the)?(?: terms)? licen[cs]e", "grant", 20), ("sublicense", "use copy modify merge publish distribute sublicense", "mit", 40)],
        "redistribution": [("redistribution and use", "redistribution and use in source and binary forms", "bsd", 40)],
        "permission": [("permission is hereby", "permission is hereby granted free of charge", "mit", 40), ("permission to use", "permission to use copy modify and or distribute", "isc", 40)],
        "copyright": [("copyright", "copyright (?:c )?(?:(?:19|20)[0-9]{2} ?)+", "copyright-notice", 20), ("copyright", "no copyright intended|copyright free", "copyright-free", 20)],
        "copyleft": [("copyleft", "copyleft", "copyleft", 20)],
        "domain": [("public domain", "(?:dedicated to|released into|placed in|in) the public domain", "public-domain", 60), ("public domain", "public domain dedication", "public-domain", 60)],
        "cc0": [("cc0", "(?:creative commons )?cc0(?: 1 0)?(?: universal)?", "cc0-1.0", 80)],
        "without": [("without warranty", "without warranty of any kind", "no-warranty", 20)],
        "warrant": [("provided as is", "provided as is (?:without|with no) warrant\\w*", "no-warranty", 20)],
        "express": [("provided as is", "provided as is (?:without|with no) express\\w*", "no-warranty", 20)],
    }
    for family, rules in named.items():
        for keyword, pattern, label, priority in rules:
            add(family, keyword, pattern, label, priority)
    return sorted(out, key=lambda r: -r[4])


def rule_table(rules: list[tuple[str, str, str, str, int]]) -> Column:
    """families: array of (keyword, rules: array of (keyword, pattern, label, priority)); a constant of the plan."""
    families = []
    for name in dict.fromkeys(r[0] for r in rules):
        own = [F.struct(F.lit(k).alias("keyword"), F.lit(p).alias("pattern"), F.lit(label).alias("label"), F.lit(rank).alias("priority")) for f, k, p, label, rank in rules if f == name]
        families.append(F.struct(F.lit(name).alias("family"), F.array(*own).alias("rules")))
    return F.array(*families)


def let(value: Column, body) -> Column:
    return F.element_at(F.transform(F.array(value), body), 1)


def blanks(s: Column) -> Column:
    return F.length(s) - F.length(F.replace(s, F.lit(" ")))


DETECTION = "array<struct<first:int,end:int,priority:int,label:string>>"


def places(joined: Column, pattern: Column, label: Column, priority: Column) -> Column:
    """Matches of one pattern as word intervals: words before a match are blanks in the texts before it."""
    empty = F.array().cast(DETECTION)

    def walk(found: Column) -> Column:
        def over(gaps: Column) -> Column:
            start = F.struct(F.lit(0).alias("at"), empty.alias("out"))

            def step(acc: Column, i: Column) -> Column:
                first = acc["at"] + blanks(F.get(gaps, i))
                end = first + blanks(F.get(found, i))
                one = F.struct(first.alias("first"), end.alias("end"), priority.alias("priority"), label.alias("label"))
                return F.struct(end.alias("at"), F.concat(acc["out"], F.array(one)).alias("out"))

            return F.aggregate(F.sequence(F.lit(0), F.size(found) - 1), start, step)["out"]

        return F.when(F.size(found) > 0, let(F.split(joined, pattern), over)).otherwise(empty)

    return let(F.regexp_extract_all(joined, pattern, F.lit(0)), walk)


def surviving(found: Column) -> Column:
    """Drops a detection that lies inside one of higher priority, or inside a longer one of the same priority."""
    def outdone(d: Column, e: Column) -> Column:
        inside = (e["first"] <= d["first"]) & (e["end"] >= d["end"])
        return inside & ((e["priority"] > d["priority"]) | ((e["priority"] == d["priority"]) & (e["end"] - e["first"] > d["end"] - d["first"])))

    return F.filter(found, lambda d: ~F.exists(found, lambda e: outdone(d, e)))


def scan(docs: DataFrame) -> DataFrame:
    """-> doc_id, n_words, base (array of word intervals and labels), kept (the rules' detections that survive).

    A null text is empty. Every row is scanned whole and alone, so repeated rows and null doc_ids do no harm.
    """
    rules = signatures()
    own = docs.select("doc_id", F.lower(F.coalesce("text", F.lit(""))).alias("low"))
    words = sorted({r[0] for r in rules} | {p.split()[0] for p, _ in BASE})
    gate = F.lit(False)
    for w in words:
        gate = gate | F.contains("low", F.lit(w))
    joined = F.when(gate, F.concat(F.lit(" "), F.array_join(F.regexp_extract_all("low", F.lit(WORD), F.lit(0)), " "))).otherwise("")
    own = own.select("doc_id", F.regexp_count("low", F.lit(WORD)).cast("long").alias("n_words"), joined.alias("joined"))
    spaced = F.concat("joined", F.lit(" "))
    base = [F.when(F.contains(spaced, F.lit(f" {p} ")), places(F.col("joined"), F.lit(f" {p}(?= |$)"), F.lit(label), F.lit(100))).otherwise(F.array().cast(DETECTION)) for p, label in BASE]
    families = F.filter(rule_table(rules), lambda f: F.contains(F.col("joined"), f["family"]))
    active = F.filter(F.flatten(F.transform(families, lambda f: f["rules"])), lambda r: F.contains(F.col("joined"), r["keyword"]))
    found = F.flatten(F.transform(active, lambda r: places(F.col("joined"), r["pattern"], r["label"], r["priority"])))
    found = F.when(F.length("joined") > 1, found).otherwise(F.array().cast(DETECTION))
    own = own.select("doc_id", "n_words", F.concat(*base).alias("base"), found.alias("found"))
    return own.select("doc_id", "n_words", "base", surviving(F.col("found")).alias("kept"))


def digest_columns(docs: DataFrame) -> DataFrame:
    """-> doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, n_detections.

    score: 1 - 2^(-w/4) for w words in surviving detections and base places.
    """
    got = scan(docs)
    start = F.transform("base", lambda d: d["first"])
    names = lambda c: F.transform(c, lambda d: d["label"])
    joined = lambda c: F.array_join(F.array_sort(F.array_distinct(c)), ",")
    words = F.aggregate(F.concat("base", "kept"), F.lit(0), lambda acc, d: acc + d["end"] - d["first"])
    return got.select(
        "doc_id", "n_words", F.size("base").cast("long").alias("n_base"), F.array_min(start).cast("long").alias("first_word"), F.array_max(start).cast("long").alias("last_word"),
        joined(names("base")).alias("base_labels"), joined(F.concat(names("base"), names("kept"))).alias("labels"),
        (1 - F.pow(F.lit(2.0), -words / 4)).alias("score"), F.size("kept").cast("long").alias("n_detections"),
    )


def op3_licenses(spark: SparkSession, sf_dir: str) -> DataFrame:
    return digest_columns(table(spark, sf_dir, "documents"))
