"""License scans by ordered signature rules, with DataFrame functions only.

A text becomes its words, joined by single spaces. Each rule is a regular expression over that line, with a keyword that
any match must hold: the keywords that occur among a text's words are found once, by intersection, and only their rules
run. A match is an interval of words. An interval inside one of a rule of higher priority, or inside a longer one of
equal priority, is suppressed; the sweep that decides it runs over the intervals in order, so nothing is joined or
grouped and a text is never copied or shuffled. The whole scan is one projection.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from twotier.llm.common import documents

#: Characters of a word, base phrases and their labels.
WORD_CHARS = r"[^\x00-\x2F\x3A-\x60\x7B-\x7F]+"
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}


def joined(label: str, name: str, major: str, minor: str) -> list[tuple[str, str, str]]:
    """A family by name and version, apart or written as one word, each way with the keyword that it holds."""
    apart = (label, name, f"(?:gnu )?{name} (?:version |v)?{major}{minor}")
    return [apart, *[(label, name + v + major, f"(?:gnu )?{name}{v}{major}{minor}") for v in ("", "v")], (label, name + "version", f"(?:gnu )?{name}version {major}{minor}")]


#: Families: label, keyword, names of the license as words. Every match of the names holds the keyword as a word.
FAMILIES = [
    ("apache", "apache", "apache(?: software)?(?: foundation)?"), ("apache-1.1", "apache", "apache(?: software)?(?: license)? (?:version |v)?1 1"), ("apache-2.0", "apache", "apache(?: software)?(?: license)? (?:version |v)?2(?: 0)?"),
    ("mit", "mit", "mit(?: x11)?"), ("x11", "x11", "x11"), ("isc", "isc", "isc"), ("bsd", "bsd", "bsd"), ("bsd-2-clause", "bsd", "(?:simplified|freebsd|2 clause) bsd|bsd 2 clause"), ("bsd-3-clause", "bsd", "(?:new|revised|modified|3 clause) bsd|bsd 3 clause"), ("bsd-4-clause", "bsd", "(?:original|4 clause) bsd|bsd 4 clause"), ("0bsd", "0bsd", "0bsd"),
    ("gpl", "gpl", "(?:gnu )?gpl"), *joined("gpl-2.0", "gpl", "2", "(?: 0)?"), *joined("gpl-3.0", "gpl", "3", "(?: 0)?"),
    ("gpl", "gnu", "gnu general public"), ("lgpl", "lesser", "(?:gnu )?lesser general public"), ("lgpl", "library", "gnu library general public"), ("lgpl", "lgpl", "(?:gnu )?lgpl"), *joined("lgpl-2.1", "lgpl", "2", " 1"), *joined("lgpl-3.0", "lgpl", "3", "(?: 0)?"),
    ("agpl", "affero", "(?:gnu )?affero general public"), ("agpl", "agpl", "(?:gnu )?agpl"), *joined("agpl-3.0", "agpl", "3", "(?: 0)?"), ("gfdl", "gfdl", "gfdl"), ("gfdl", "documentation", "gnu free documentation"),
    ("mpl", "mozilla", "mozilla public"), ("mpl", "mpl", "mpl"), ("mpl-1.1", "mpl", "mpl (?:version |v)?1 1"), ("mpl-2.0", "mpl", "mpl (?:version |v)?2(?: 0)?"), ("epl", "eclipse", "eclipse public"), ("epl", "epl", "epl"), ("cddl", "cddl", "cddl"), ("cddl", "distribution", "common development and distribution"),
    ("cpl", "cpl", "cpl"), ("cpl", "common", "common public"), ("artistic", "artistic", "artistic"), ("artistic-2.0", "artistic", "artistic (?:license )?(?:version |v)?2(?: 0)?"), ("zlib", "zlib", "zlib(?: libpng)?"), ("boost", "boost", "boost(?: software)?"), ("python", "psf", "psf"), ("python", "foundation", "python software foundation"), ("php", "php", "php"), ("ruby", "ruby", "ruby"),
    ("unlicense", "unlicense", "unlicense"), ("wtfpl", "wtfpl", "wtfpl"), ("eupl", "eupl", "eupl"), ("eupl", "european", "european union public"), ("cecill", "cecill", "cecill"), ("ofl", "ofl", "(?:sil )?ofl"), ("ofl", "sil", "sil open font"), ("w3c", "w3c", "w3c(?: software)?"), ("postgresql", "postgresql", "postgresql"), ("openssl", "openssl", "openssl"), ("ncsa", "ncsa", "(?:university of illinois )?ncsa"),
    ("ms-pl", "microsoft", "microsoft public"), ("ms-rl", "reciprocal", "microsoft reciprocal"), ("sspl", "sspl", "sspl"), ("sspl", "server", "server side public"), ("elastic", "elastic", "elastic"), ("busl", "busl", "busl"), ("busl", "business", "business source"), ("odbl", "odbl", "odbl"), ("odbl", "database", "open database"), ("odc-by", "odc", "odc by"), ("pddl", "pddl", "pddl"), ("ogl", "ogl", "(?:uk )?ogl"), ("ogl", "government", "open government"),
    ("cc0", "cc0", "cc0"), ("cc0", "zero", "creative commons zero"), ("cc-by", "attribution", "creative commons attribution"), ("cc-by-sa", "sharealike", "creative commons attribution sharealike"), ("cc-by-nc", "noncommercial", "creative commons attribution noncommercial"), ("cc-by-nd", "noderivatives", "creative commons attribution noderivatives"), ("cc-by-nd", "noderivs", "creative commons attribution noderivs"),
    ("cc-by-sa", "cc", "cc by sa"), ("cc-by-nc", "cc", "cc by nc"), ("cc-by-nd", "cc", "cc by nd"), ("cc-by-nc-sa", "cc", "cc by nc sa"), ("cc-by-nc-nd", "cc", "cc by nc nd"), ("cc-by-4.0", "cc", "cc by 4 0"), ("cc-by-3.0", "cc", "cc by 3 0"), ("cc-by-sa-4.0", "cc", "cc by sa 4 0"), ("cc-by-sa-3.0", "cc", "cc by sa 3 0"),
]
#: Forms in which a family is named: expression around the name, priority, score.
FORMS = [
    (r"(?:licen[cs]ed|released|distributed|published|available|provided|covered) (?:to you )?under (?:the |a )?(?:terms (?:and conditions )?of )?(?:the |a )?(?:{n})(?: (?:public )?licen[cs]es?)?", 3, 1.0),
    (r"spdx licen[cs]e identifier (?:{n})(?: only| or later)?", 3, 1.0),
    (r"(?:{n})(?: public)? licen[cs]e(?:s|d)?(?: (?:version |v)?\d+(?: \d+)?)?", 2, 0.9),
    (r"licen[cs]e (?:is )?(?:the )?(?:{n})", 1, 0.7),
]
#: Names that are no common words stand for the license without a form.
BARE = {"apache-2.0", "gpl-2.0", "gpl-3.0", "lgpl", "agpl", "gfdl", "cddl", "wtfpl", "eupl", "cecill", "odbl", "pddl", "cc0", "unlicense", "cc-by-sa", "cc-by-nc", "cc-by-nd", "cc-by-nc-sa", "cc-by-nc-nd", "cc-by-4.0", "cc-by-3.0", "cc-by-sa-4.0", "cc-by-sa-3.0"}
#: Notices that name no license: label, keyword, expression, priority, score.
NOTICES = [
    ("mit", "charge", "permission is hereby granted free of charge to any person obtaining a copy(?: of this software)?", 3, 1.0),
    ("isc", "fee", "permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted", 3, 1.0),
    ("bsd", "redistribution", "redistribution and use in source and binary forms with or without modification are permitted(?: provided that)?", 3, 1.0),
    ("gpl", "redistribute", "you can redistribute it and or modify it under the terms of the gnu general public license", 3, 1.0),
    ("no-warranty", "warranty", "(?:provided )?as is without warranty of any kind(?: express or implied)?", 2, 0.6),
    ("no-warranty", "merchantability", "implied warrant(?:y|ies) of merchantability", 1, 0.5),
    ("public-domain", "domain", "(?:released|dedicated|placed) (?:in)?to the public domain|in the public domain", 2, 0.8),
    ("public-domain", "waived", "waived all copyright", 2, 0.8),
    ("copyright", "copyright", r"copyright (?:c )?(?:19|20)\d\d(?: (?:19|20)\d\d)?(?: by)?", 1, 0.5),
    ("copyright", "copyrighted", "copyrighted (?:material|work)", 1, 0.5),
    ("proprietary", "proprietary", "(?:confidential and proprietary|proprietary and confidential|proprietary licen[cs]e)", 2, 0.8),
    ("proprietary", "reproduced", "(?:may not|must not|no part of this (?:work|book|publication|document) may) be reproduced", 2, 0.7),
    ("proprietary", "permission", "without (?:the )?(?:prior )?(?:express )?(?:written )?permission", 1, 0.5),
    ("non-commercial", "commercial", "(?:non commercial use only|not for commercial use)", 2, 0.7),
    ("reserved", "reserved", "all rights reserved(?: worldwide)?", 1, 0.6),
    ("licensed", "license", "(?:see|read) (?:the )?(?:file )?license (?:file|txt|for details)", 0, 0.3),
    ("apache-2.0", "compliance", "you may not use this (?:file|software|work) except in compliance with the license", 3, 1.0),
    ("apache-2.0", "applicable", "unless required by applicable law or agreed to in writing", 2, 0.8),
    ("mit", "notice", "the above copyright notice and this permission notice shall be included in all copies(?: or substantial portions)?", 3, 1.0),
    ("mit", "sublicense", "to use copy modify merge publish distribute sublicense and or sell copies", 3, 0.9),
    ("bsd", "redistributions", "redistributions of source code must retain the above copyright notice", 3, 1.0),
    ("bsd", "redistributions", "redistributions in binary form must reproduce the above copyright notice", 3, 1.0),
    ("bsd-3-clause", "endorse", "neither the names? of .{0,80}?may be used to endorse or promote products", 3, 1.0),
    ("bsd-4-clause", "advertising", "all advertising materials mentioning features or use of this software must display", 3, 1.0),
    ("lgpl", "lesser", "under the terms of the gnu lesser general public license", 3, 1.0),
    ("lgpl", "library", "under the terms of the gnu library general public license", 3, 1.0),
    ("agpl", "affero", "under the terms of the gnu affero general public license", 3, 1.0),
    ("gpl", "foundation", "(?:gnu )?general public license as published by the free software foundation", 3, 1.0),
    ("gpl", "received", "you should have received a copy of the gnu (?:lesser |affero )?general public license", 3, 0.9),
    ("gpl", "copyleft", "(?:strong|weak|this is a) copyleft", 1, 0.5),
    ("gfdl", "invariant", "with no invariant sections no front cover texts and no back cover texts", 3, 1.0),
    ("mpl-2.0", "mozilla", "this source code form is subject to the terms of the mozilla public license(?: v 2 0)?", 3, 1.0),
    ("mpl-1.1", "mozilla", "the contents of this file are subject to the mozilla public license", 3, 1.0),
    ("epl", "eclipse", "accompanying materials are made available under the terms of the eclipse public license", 3, 1.0),
    ("cddl", "distribution", "subject to the terms of the common development and distribution license", 3, 1.0),
    ("zlib", "misrepresented", "the origin of this software must not be misrepresented", 3, 1.0),
    ("zlib", "altered", "altered source versions must be plainly marked as such", 3, 0.9),
    ("boost", "organization", "free of charge to any person or organization obtaining a copy", 3, 1.0),
    ("unlicense", "unencumbered", "this is free and unencumbered software(?: released into the public domain)?", 3, 1.0),
    ("cc0", "extent", "to the extent possible under law .{0,120}?waived all copyright", 3, 1.0),
    ("cc-by", "creative", "this (?:work|article|document|page|file|image) is (?:licensed|made available|distributed) under a creative commons attribution", 3, 1.0),
    ("cc-by", "creative", r"creative commons attribution \d 0(?: international| unported| generic)?", 2, 0.9),
    ("cc-by-nc", "attribution", r"attribution non commercial \d 0", 2, 0.9),
    ("cc-by-sa", "attribution", r"attribution share alike \d 0", 2, 0.9),
    ("ofl", "reserved", "with reserved font name", 3, 0.9),
    ("openssl", "toolkit", "developed by the openssl project for use in the openssl toolkit", 3, 1.0),
    ("postgresql", "agreement", "without a written agreement is hereby granted", 2, 0.8),
    ("isc", "disclaims", "the author disclaims all warranties with regard to this software", 2, 0.8),
    ("no-warranty", "fitness", "fitness for a particular purpose", 1, 0.4),
    ("no-warranty", "liable", "in no event (?:shall|will) .{0,80}?be (?:held )?liable", 1, 0.5),
    ("no-warranty", "risk", "use (?:it )?at your own risk", 1, 0.4),
    ("public-domain", "known", "no known copyrights?(?: restrictions)?", 2, 0.7),
    ("public-domain", "domain", "this (?:work|file|book|image) is in the public domain", 3, 0.9),
    ("proprietary", "unauthorized", "unauthorized (?:copying|reproduction|use|distribution)", 2, 0.7),
    ("proprietary", "prohibited", "(?:reproduction|copying|redistribution) (?:in whole or in part )?(?:is )?(?:strictly )?prohibited", 2, 0.7),
    ("proprietary", "secrets", "(?:contains|constitutes?) trade secrets", 2, 0.6),
    ("proprietary", "secret", "(?:is|constitutes) a trade secret", 2, 0.6),
    ("proprietary", "evaluation", "for evaluation (?:purposes|use) only", 2, 0.6),
    ("proprietary", "agreement", "end user licen[cs]e agreement", 2, 0.7),
    ("non-commercial", "personal", "for personal (?:and )?non commercial use(?: only)?", 2, 0.7),
    ("non-commercial", "educational", "for (?:research and )?educational (?:purposes|use) only", 2, 0.6),
    ("no-derivatives", "derivative", "no derivative works?", 2, 0.6),
    ("permission", "courtesy", "used by courtesy of", 1, 0.3),
    ("permission", "kind", "(?:used|reprinted) (?:by|with) (?:the )?kind permission", 1, 0.4),
    ("trademark", "trademark", "is a (?:registered )?trademark of", 1, 0.3),
    ("trademark", "trademarks", "(?:are|all) (?:registered )?trademarks", 1, 0.3),
]
TIERS = 4


def rules() -> list[tuple[str, str, str, int, float]]:
    """All rules: label, keyword, expression, priority, score."""
    out = list(NOTICES)
    for label, keyword, name in FAMILIES:
        out += [(label, keyword, form.replace("{n}", name), tier, score) for form, tier, score in FORMS]
        if label in BARE:
            out.append((label, keyword, f"(?:{name})", 1, 0.6))
    return out


def _literal(text: str) -> str:
    return "r'" + text + "'"


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Scan of every row: ``doc_id, n_words, n_base, first_word, last_word, base_labels, labels, score, spans``.

    ``spans`` are the detections that stay, in text order: first word, end word, priority, rule, label, score. A null
    text counts as empty: no words, null places, empty labels, score 0. Other columns are ignored; repeated rows are
    scanned each.
    """
    table = rules()
    structs = ", ".join(f"named_struct('no', {i}, 'label', '{label}', 'keyword', '{keyword}', 'pattern', {_literal('(?<= )(?:' + x + ')(?= )')}, 'tier', {tier}, 'score', {score}D)" for i, (label, keyword, x, tier, score) in enumerate(table))
    keywords = sorted({r[1] for r in table} | {p.split()[-1] for p in BASE})
    base = "(?<= )(?:" + "|".join(BASE) + ")(?= )"
    span = "struct<first:int, order_tier:int, order_stop:int, no:int, label:string, score:double>"
    spaces = "(length({0}) - length(replace({0}, ' ', '')))"

    rows = docs.select(F.col(id_col).alias("doc_id"), F.coalesce(F.col(text_col).cast("string"), F.lit("")).alias("text"))
    lower = F.translate("text", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    rows = rows.select("doc_id", F.regexp_extract_all(lower, F.lit(WORD_CHARS), F.lit(0)).alias("words"))
    rows = rows.select("doc_id", F.size("words").cast("long").alias("n_words"), F.array_intersect("words", F.array(*[F.lit(k) for k in keywords])).alias("kw"), "words")
    rows = rows.select("doc_id", "n_words", "kw", F.when(F.size("kw") > 0, F.concat(F.lit(" "), F.array_join("words", " "), F.lit(" "))).alias("line"))

    places = f"""zip_with(regexp_extract_all(line, r.pattern, 0), split(line, r.pattern), (m, p) -> named_struct('m', m, 'gap', {spaces.format('p')}, 'in', {spaces.format('m')}))"""
    intervals = f"""aggregate(filter({places}, x -> x.m is not null),
        named_struct('at', -1, 'out', cast(array() as array<{span}>)),
        (a, x) -> named_struct('at', a.at + x.gap + x.in, 'out', concat(a.out, array(cast(
            named_struct('first', a.at + x.gap, 'order_tier', -r.tier, 'order_stop', -(a.at + x.gap + x.in + 1), 'no', r.no, 'label', r.label, 'score', r.score) as {span})))),
        a -> a.out)"""
    found = f"flatten(transform(filter(array({structs}), r -> array_contains(kw, r.keyword)), r -> {intervals}))"
    kept = f"""aggregate(array_sort(found), named_struct('tops', array_repeat(-1, {TIERS}), 'out', cast(array() as array<{span}>)),
        (a, d) -> if(exists(transform(a.tops, (v, t) -> t >= -d.order_tier and v >= -d.order_stop), x -> x), a,
            named_struct('tops', transform(a.tops, (v, t) -> if(t = -d.order_tier, greatest(v, -d.order_stop), v)), 'out', concat(a.out, array(d)))),
        a -> a.out)"""
    # Each step refers to the one before by name, so that no regular expression runs twice.
    rows = rows.withColumn("found", F.when(F.col("line").isNotNull(), F.expr(found)))
    rows = rows.withColumn("kept", F.expr(kept))
    rows = rows.withColumn("base", F.when(F.arrays_overlap("kw", F.array(*[F.lit(p.split()[-1]) for p in BASE])), F.regexp_extract_all("line", F.lit(base), F.lit(0))))
    rows = rows.withColumn("gaps", F.when(F.size("base") > 0, F.split("line", base)))
    first = F.expr(spaces.format("element_at(gaps, 1)") + " - 1")
    last = F.expr(f"n_words - {spaces.format('element_at(gaps, -1)')} - {spaces.format('element_at(base, -1)')}")
    names = F.array_distinct(F.transform("base", lambda p: F.element_at(F.create_map(*[F.lit(x) for kv in BASE.items() for x in kv]), p)))
    none = F.expr("cast(array() as array<string>)")
    base_labels = F.coalesce(names, none)
    own = F.coalesce(F.transform("kept", lambda d: d["label"]), none)
    best = F.greatest(F.coalesce(F.array_max(F.transform("kept", lambda d: d["score"])), F.lit(0.0)), F.when(F.size("base") > 0, F.lit(0.5)).otherwise(F.lit(0.0)))
    spans = F.transform("kept", lambda d: F.struct(d["first"].alias("first"), (-d["order_stop"]).alias("stop"), (-d["order_tier"]).alias("priority"), d["no"].alias("rule"), d["label"].alias("label"), d["score"].alias("score")))
    return rows.select(
        "doc_id", "n_words", F.greatest(F.coalesce(F.size("base"), F.lit(0)), F.lit(0)).cast("long").alias("n_base"),
        F.when(F.size("base") > 0, first).cast("long").alias("first_word"), F.when(F.size("base") > 0, last).cast("long").alias("last_word"),
        F.array_join(F.array_sort(base_labels), ",").alias("base_labels"), F.array_join(F.array_sort(F.array_distinct(F.concat(base_labels, own))), ",").alias("labels"),
        best.alias("score"), spans.alias("spans"),
    )


def op3_license_rules(spark, sf_dir):
    return scan(documents(spark, sf_dir)).select("doc_id", "n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score")
