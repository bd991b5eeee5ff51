r"""Operator 8: license scan by ordered signature rules (DataFrame functions only).

Texts become `norm`: A-Z lowered, words `[^\x00-\x2F\x3A-\x60\x7B-\x7F]+` joined and framed by single blanks. Some
hundred signature rules are written as regexes over such words. A document-wide keyword expression gates them, each
rule has a keyword of its own, and only rules whose keyword occurs are tried. A match is a span of words; spans that lie
within another are suppressed, at equal span the rule of higher priority stays (ties: the earlier rule).

Defined results: null and empty texts have no words, labels '' and score 0; there is no length limit (all work per text
is linear in its words and matches); repeated rows are scanned alike; extra columns are kept by scan(), an extra column
with an output name is replaced; an empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import lower_ascii, read_table

#: The phrases of the base scan and their labels.
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}
NOT_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"
L = "licen[cs]e"
V = "(?: v(?:ersion)?)?"


def _rules() -> list[tuple[str, int, str, str, float]]:
    """(label, priority, keyword, regex over words, weight) in order; the first ones are the base phrases."""
    out: list[tuple[str, int, str, str, float]] = [(label, 50, phrase, phrase, 1.0) for phrase, label in BASE.items()]

    def add(label: str, keyword: str, *regexes: str, priority: int = 40, weight: float = 0.9) -> None:
        out.extend((label, priority, keyword, r, weight) for r in regexes)

    # the GNU family: title, short name and joined forms, with and without "or later"
    gnu = {"gpl": "general public", "lgpl": "(?:lesser|library) general public", "agpl": "affero general public"}
    versions = {"gpl": ("1", "2", "3"), "lgpl": ("2", "2 1", "3"), "agpl": ("1", "3")}
    later = "(?: of the licen[cs]e)? (?:or (?:at your option )?any later version|or later|or newer|plus)"
    for name, title in gnu.items():
        for v in versions[name]:
            tag = f"{name}-{v.replace(' ', '.')}" + ("" if " " in v else ".0")
            number = v if " " in v else f"{v}(?: 0)?"
            add(tag, "public", f"gnu {title} {L}{V} {number}", f"{title} {L}{V} {number}", priority=42, weight=1.0)
            add(f"{tag}-or-later", "later", f"(?:gnu )?{title} {L} (?:as published by the free software foundation )?(?:either )?{V.strip()}{' ' if not V else ''} ?{number}{later}", f"(?:gnu )?{name} ?v?{number}{later}", priority=46, weight=1.0)
            add(tag, name, f"(?:gnu )?{name}{V} {number}", f"{name}v{v}", priority=36, weight=0.8)
        add(name, "public", f"gnu {title} {L}", priority=20, weight=0.7)
        add(name, name, f"gnu {name}", f"{name} {L}d?", f"{L}d under the {name}", priority=18, weight=0.6)
    for v in ("1 1", "1 2", "1 3"):
        add(f"gfdl-{v.replace(' ', '.')}", "documentation", f"gnu free documentation {L}{V} {v}", priority=42, weight=1.0)
    add("gfdl", "documentation", f"gnu free documentation {L}", priority=20, weight=0.7)

    # Creative Commons: short name, full title, deed address, each with and without a version
    parts = {"by": "attribution", "sa": "share ?alike", "nc": "non ?commercial", "nd": "no ?deriv(?:ative)?s?(?: works)?"}
    for kind in ("by nc sa", "by nc nd", "by nc", "by sa", "by nd", "by"):
        label = "cc-" + kind.replace(" ", "-")
        title = "creative commons " + " ".join(parts[p] for p in kind.split())
        for v in ("1 0", "2 0", "2 5", "3 0", "4 0"):
            tag = f"{label}-{v.replace(' ', '.')}"
            add(tag, "cc by", f"cc {kind} {v}", priority=44, weight=1.0)
            add(tag, "creative", f"{title}(?: international| unported| generic)?(?: public)?(?: {L})? {v}(?: international| unported| generic)?", priority=44, weight=1.0)
            add(tag, "creativecommons", f"creativecommons org licenses {kind} {v}", priority=45, weight=1.0)
        add(label, "cc by", f"cc {kind}", priority=30, weight=0.8)
        add(label, "creative", title, priority=30, weight=0.9)
    add("cc0-1.0", "cc0", "cc0(?: 1 0)?(?: universal)?", priority=40, weight=0.9)
    add("cc0-1.0", "publicdomain", "creativecommons org publicdomain zero 1 0", priority=45, weight=1.0)
    add("public-domain", "public domain", "(?:released|placed|dedicated) (?:in|into|to) the public domain", "creative commons public domain", priority=20, weight=0.6)

    # Permissive texts
    add("mit", "mit", f"mit {L}", f"{L}d under (?:the )?(?:terms of the )?mit", f"the mit x11 {L}", priority=38)
    add("mit", "under the mit", "released under the mit", priority=38)
    add("mit", "permission", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files", priority=48, weight=1.0)
    add("mit-0", "attribution", f"mit no attribution(?: {L})?", priority=44, weight=1.0)
    add("x11", "x11", f"x11 {L}", "mit x11", priority=38)
    add("isc", "isc", f"isc {L}", f"under the isc(?: {L})?", priority=38)
    add("isc", "permission", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", priority=48, weight=1.0)
    for v, label in (("1 0", "apache-1"), ("1 1", "apache-1.1"), ("2(?: 0)?", "apache-2")):
        add(label, "apache", f"apache(?: software)? {L}{V} {v}", f"apache {v}", f"apache org {L}s {L} {v}", priority=43, weight=1.0)
    add("apache", "apache", f"apache(?: software)? {L}", priority=20, weight=0.7)
    for n, word in (("0", "zero"), ("1", "one"), ("2", "two"), ("3", "three"), ("4", "four")):
        add(f"bsd-{n}-clause", "clause", f"bsd {n} clause(?: {L})?", f"(?:{n}|{word}) clause bsd(?: {L})?", priority=42, weight=1.0)
    add("bsd-3-clause", "bsd", f"(?:new|modified|revised) bsd(?: {L})?", priority=40)
    add("bsd-2-clause", "bsd", f"(?:simplified|freebsd) bsd(?: {L})?", f"freebsd {L}", priority=40)
    add("bsd-4-clause", "bsd", f"(?:original|old) bsd(?: {L})?", priority=40)
    add("bsd", "bsd", f"bsd(?: style)? {L}", f"{L}d under (?:the )?bsd", priority=20, weight=0.7)
    add("bsd", "redistribution", "redistribution and use in source and binary forms with or without modification are permitted", priority=34, weight=0.9)

    # Versioned public licenses: title words, short name, versions
    versioned = {
        "mpl": ("mozilla public", ("1 0", "1 1", "2 0")), "epl": ("eclipse public", ("1 0", "2 0")), "cddl": ("common development and distribution", ("1 0", "1 1")),
        "cpl": ("common public", ("1 0",)), "eupl": ("european union public", ("1 0", "1 1", "1 2")), "artistic": ("artistic", ("1 0", "2 0")), "osl": ("open software", ("1 0", "2 0", "2 1", "3 0")),
        "afl": ("academic free", ("1 1", "1 2", "2 0", "2 1", "3 0")), "apsl": ("apple public source", ("1 0", "1 1", "1 2", "2 0")), "ofl": ("(?:sil )?open font", ("1 0", "1 1")), "lppl": ("latex project public", ("1 0", "1 1", "1 2", "1 3")),
        "zpl": ("zope public", ("1 1", "2 0", "2 1")), "sspl": ("server side public", ("1 0",)), "busl": ("business source", ("1 0", "1 1")), "ecl": ("educational community", ("1 0", "2 0")), "npl": ("netscape public", ("1 0", "1 1")),
        "rpl": ("reciprocal public", ("1 1", "1 5")), "qpl": ("q public", ("1 0",)), "ipl": ("ibm public", ("1 0",)), "odbl": ("open database", ("1 0",)), "pddl": ("public domain dedication and", ("1 0",)), "elastic": ("elastic", ("1 0", "2 0")), "php": ("php", ("3 0", "3 1")),
        "w3c": ("w3c software(?: notice and)?", ("1 0",)), "cecill": ("cecill free software", ("1 0", "2 0", "2 1")), "oclc": ("oclc research public", ("2 0",)), "upl": ("universal permissive", ("1 0",)), "blueoak": ("blue oak model", ("1 0 0",)), "mulan": ("mulan (?:psl|permissive software)", ("1", "2")),
    }
    for name, (title, vs) in versioned.items():
        key = title.split()[-1].strip("()?:") if "(" not in title.split()[-1] else L[:5]
        for v in vs:
            short = v.removesuffix(" 0") if v.count(" ") == 1 else v
            add(f"{name}-{v.replace(' ', '.')}", key, f"{title} {L}{V} {short}(?: 0)?", priority=42, weight=1.0)
            add(f"{name}-{v.replace(' ', '.')}", name, f"{name}{V} {v}", priority=36, weight=0.8)
        add(name, key, f"{title} {L}", priority=20, weight=0.7)
    singles = {
        "bsl-1.0": ("boost", f"boost software {L}(?: 1 0)?"), "zlib": ("zlib", f"zlib(?: libpng)? {L}"), "libpng": ("libpng", f"libpng {L}"), "unlicense": ("unlicense", "the unlicense"), "wtfpl": ("wtfpl", f"wtfpl|do what the fuck you want to public {L}"),
        "openssl": ("openssl", f"openssl {L}"), "psf-2.0": ("python", f"python software foundation {L}(?: version 2)?"), "ruby": ("ruby", f"ruby {L}"), "ms-pl": ("microsoft", f"microsoft public {L}"), "ms-rl": ("microsoft", f"microsoft reciprocal {L}"),
        "ncsa": ("ncsa", f"(?:university of illinois )?ncsa(?: open source)? {L}"), "postgresql": ("postgresql", f"postgresql {L}"), "vim": ("vim", f"vim {L}"), "curl": ("curl", f"curl {L}"), "json": ("json", f"json {L}"), "beerware": ("beerware", f"beerware(?: {L})?"),
        "ftl": ("freetype", f"freetype(?: project)? {L}"), "ijg": ("jpeg", f"independent jpeg group {L}"), "intel": ("intel", f"intel open source {L}"), "sleepycat": ("sleepycat", f"sleepycat {L}"), "tcl": ("tcl", f"tcl tk {L}"), "icu": ("icu", f"icu {L}"),
        "unicode": ("unicode", f"unicode {L} agreement"), "hippocratic": ("hippocratic", f"hippocratic {L}"), "commons-clause": ("commons", f"commons clause(?: {L})?"), "proprietary": ("reserved", "all rights reserved"), "unknown-license": ("terms", f"{L}d under the terms of"),
    }
    for label, (key, regex) in singles.items():
        add(label, key, regex, priority=10 if label in ("proprietary", "unknown-license") else 40, weight=0.4 if label in ("proprietary", "unknown-license") else 0.9)

    # SPDX tags
    spdx = {"mit": "mit", "apache 2 0": "apache-2", "isc": "isc", "zlib": "zlib", "unlicense": "unlicense", "wtfpl": "wtfpl", "cc0 1 0": "cc0-1.0", "bsl 1 0": "bsl-1.0"} | {f"bsd {n} clause": f"bsd-{n}-clause" for n in (0, 1, 2, 3, 4)}
    spdx |= {f"{n} {v if ' ' in v else v + ' 0'}{m}": f"{n}-{v.replace(' ', '.') if ' ' in v else v + '.0'}{m.replace(' ', '-') if 'later' in m else ''}" for n, vs in versions.items() for v in vs for m in ("", " only", " or later")}
    for tag, label in spdx.items():
        add(label, "spdx", f"spdx {L} identifier {tag}", priority=49, weight=1.0)
    return out


RULES = _rules()
#: What every match needs: "licen.." where the rule demands that word, else the rule's keyword. Documents without any of
#: these are not looked at further.
GATE = "|".join(sorted({"licen" if L in r.replace(f"(?: {L})?", "") else k for _, _, k, r, _ in RULES}))


def normalized(text: Column) -> Column:
    body = F.regexp_replace(lower_ascii(F.coalesce(text, F.lit(""))), NOT_WORD, " ")
    return F.concat(F.lit(" "), F.trim(body), F.lit(" "))


def _rule_table() -> Column:
    """All rules as one constant array."""
    import json

    rows = [{"no": i, "label": label, "priority": p, "keyword": k, "regex": f"(?<= )((?:{r}))(?= )", "weight": w, "base": i < len(BASE)} for i, (label, p, k, r, w) in enumerate(RULES)]
    return F.from_json(F.lit(json.dumps(rows)), "array<struct<no int, label string, priority int, keyword string, regex string, weight double, base boolean>>")


def _spans(norm: Column, regex: Column) -> Column:
    """Word spans of a rule's matches: matches are framed by control marks, then found again among the words."""
    marked = F.split(F.trim(F.regexp_replace(norm, regex, F.lit("\x01$1\x02"))), " ")
    first = F.filter(F.transform(marked, lambda w, i: F.when(w.startswith("\x01"), i)), lambda x: x.isNotNull())
    last = F.filter(F.transform(marked, lambda w, i: F.when(w.endswith("\x02"), i)), lambda x: x.isNotNull())
    return F.arrays_zip(first.alias("first"), last.alias("last"))


def scan(docs: DataFrame, text: str = "text") -> DataFrame:
    """docs + n_words, hits (every match), base_labels, labels (arrays), n_base, first_word, last_word, score."""
    out = docs.withColumn("__norm", normalized(F.col(text)))
    out = out.withColumn("n_words", F.when(F.length("__norm") == 2, 0).otherwise(F.length("__norm") - F.length(F.replace("__norm", F.lit(" "))) - 1).cast("long"))
    gated = F.col("__norm").rlike(f" (?:{GATE})")
    tried = F.filter(_rule_table(), lambda r: F.contains(F.col("__norm"), r["keyword"]))
    spans = lambda r: F.transform(_spans(F.col("__norm"), r["regex"]), lambda s: F.struct(s["first"], (-s["last"]).alias("last_neg"), (-r["priority"]).alias("priority_neg"), r["no"].alias("no"), r["label"].alias("label"), r["weight"].alias("weight"), r["base"].alias("base")))
    kind = "array<struct<first int, last_neg int, priority_neg int, no int, label string, weight double, base boolean>>"
    out = out.withColumn("hits", F.when(gated, F.sort_array(F.flatten(F.transform(tried, spans)))).otherwise(F.array().cast(kind)))
    base = F.filter("hits", lambda h: h["base"])
    # in this order an enclosing span comes first, so a span is inside another iff it ends no later than some span before it
    start = F.struct(F.lit(-1).alias("end"), F.array().cast("array<string>").alias("labels"), F.lit(0.0).alias("score"))
    step = lambda a, h: F.when(-h["last_neg"] <= a["end"], a).otherwise(F.struct((-h["last_neg"]).alias("end"), F.array_union(a["labels"], F.array(h["label"])).alias("labels"), F.greatest(a["score"], h["weight"]).alias("score")))
    out = out.withColumn("__method", F.aggregate("hits", start, step))
    out = out.withColumn("base_labels", F.sort_array(F.array_distinct(F.transform(base, lambda h: h["label"]))))
    out = out.withColumn("labels", F.sort_array(F.array_union(F.col("base_labels"), F.col("__method.labels"))))
    out = out.withColumn("n_base", F.size(base).cast("long"))
    out = out.withColumn("first_word", F.array_min(F.transform(base, lambda h: h["first"])).cast("long"))
    out = out.withColumn("last_word", F.array_max(F.transform(base, lambda h: h["first"])).cast("long"))
    return out.withColumn("score", F.col("__method.score")).drop("__norm", "__method")


def op8_license_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = scan(read_table(spark, sf_dir, "documents").select("doc_id", "text"))
    return found.select("doc_id", "n_words", "n_base", "first_word", "last_word", F.array_join("base_labels", ",").alias("base_labels"), F.array_join("labels", ",").alias("labels"), "score")


QUERIES = {"op8_license_rules": op8_license_rules}
ORACLE_SQL: dict[str, str] = {}
