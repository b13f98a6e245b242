"""License scans with ordered signature rules; DataFrame functions only.

A text becomes its words in one line. Its set of words is met with the rules' keywords, a hash lookup per word;
only rules whose keyword is there have their pattern run. Every match is a detection with an interval. A
detection that lies inside another one is dropped if the other's rule has a higher priority, or the same and a
longer match, or comes first: "gnu lesser general public license version 3" is not also a general public
license. What is left gives the labels; the base phrases' labels always stay.

Everything happens within a row: no shuffle, no explode, no join, whatever the source. Work in a row grows with its length and
its matches: places are running sums over blocks, containment is one pass over the sorted matches with those still open, and no
pattern looks ahead past its own next beginning.

Null, empty and word-less texts have no words, labels or detections and the score 0. Very long texts are scanned whole. Of equal
intervals the first rule in the list stays. Repeated rows are scanned each; an empty table gives an empty result; extra columns
of any name are not looked at.
"""

from __future__ import annotations

from typing import NamedTuple

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

#: The base phrases.
BASE = (("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc"))

NOT_A_WORD = r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+"


class Signature(NamedTuple):
    label: str
    keyword: str  # a word every match has
    priority: int
    score: float
    pattern: str  # over words between single spaces


V = r"(?: version)? "
OR_LATER = r"(?: only| or later| or any later version| or at your option any later version)?"


def _versioned(label: str, keyword: str, name: str, versions: str, priority: int = 60, score: float = 0.95) -> list[Signature]:
    """A rule for each version, written "x.y" (the ".0" of a whole version is optional), and a weaker one for the bare name."""
    out = []
    for v in versions.split():
        number = v.replace(".", " ")
        number = number[:-2] + "(?: 0)?" if number.endswith(" 0") else number
        out.append(Signature(f"{label}-{v.removesuffix('.0')}", keyword, priority, score, f"{name}(?: license)?{V}v?{number}{OR_LATER}(?! [0-9] )"))
    return [*out, Signature(label, keyword, priority - 20, 0.7, name)]


def _named(priority: int, score: float, rows: str) -> list[Signature]:
    out = []
    for row in rows.strip().splitlines():
        label, keyword, pattern = (x.strip() for x in row.split("|", 2))
        out.append(Signature(label, keyword, priority, score, pattern))
    return out


def signatures() -> list[Signature]:
    """All rules, in the order that breaks ties."""
    rules: list[Signature] = []
    # whole notices and texts
    rules += _named(90, 1.0, """
        mit | granted | permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files
        isc | granted | permission to use copy modify and or distribute this software for any purpose with or without fee is hereby granted
        bsd-3-clause | endorse | neither the name of(?:(?! nor the names of | neither the name of ).)++ nor the names of its contributors may be used to endorse or promote products
        bsd-2-clause | redistributions | redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer
        apache-2 | compliance | licensed under the apache license version 2 0 the license you may not use this file except in compliance with the license
        gpl-3 | redistribute | you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3
        gpl-2 | redistribute | you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2
        lgpl-3 | redistribute | you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3
        lgpl-2.1 | redistribute | you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1
        agpl-3 | affero | under the terms of the gnu affero general public license as published by the free software foundation either version 3
        mpl-2 | mozilla | subject to the terms of the mozilla public license v 2 0
        unlicense | unencumbered | this is free and unencumbered software released into the public domain
        zlib | altered | altered source versions must be plainly marked as such and must not be misrepresented as being the original software
        boost-1 | boost | distributed under the boost software license version 1 0
        cc0-1 | waived | (?:to the extent possible under law(?:(?! has waived | to the extent possible under law ).)*+ )?has waived all copyright and related or neighboring rights
        json | evil | the software shall be used for good not evil
        beerware | beer | you can buy me a beer in return
    """)  # fmt: skip
    # named licenses with versions
    rules += _versioned("agpl", "affero", r"(?:gnu )?affero (?:general )?public license", "1.0 3.0", 75)
    rules += _versioned("lgpl", "general", r"(?:gnu )?(?:lesser|library) general public license", "2.0 2.1 3.0", 75)
    rules += _versioned("gpl", "general", r"(?:gnu )?general public license", "1.0 2.0 3.0", 70)
    rules += _versioned("fdl", "documentation", r"(?:gnu )?free documentation license", "1.1 1.2 1.3", 70)
    rules += _versioned("agpl", "agpl", r"(?:gnu )?agpl", "1.0 3.0", 65)
    rules += _versioned("lgpl", "lgpl", r"(?:gnu )?lgpl", "2.0 2.1 3.0", 65)
    rules += _versioned("gpl", "gpl", r"(?:gnu )?gpl", "1.0 2.0 3.0", 65)
    rules += _versioned("fdl", "gfdl", r"gfdl", "1.1 1.2 1.3", 65)
    rules += _versioned("apache", "apache", r"apache(?: software)? license", "1.0 1.1 2.0", 70)
    rules += _versioned("apache", "asl", r"asl", "1.1 2.0", 55)
    rules += _versioned("mpl", "mozilla", r"mozilla public license", "1.0 1.1 2.0", 70)
    rules += _versioned("mpl", "mpl", r"mpl", "1.0 1.1 2.0", 55)
    rules += _versioned("epl", "eclipse", r"eclipse public license", "1.0 2.0", 70)
    rules += _versioned("edl", "eclipse", r"eclipse distribution license", "1.0", 70)
    rules += _versioned("eupl", "european", r"european union public licen[cs]e", "1.0 1.1 1.2", 70)
    rules += _versioned("eupl", "eupl", r"eupl", "1.0 1.1 1.2", 65)
    rules += _versioned("cddl", "development", r"common development and distribution license", "1.0 1.1", 70)
    rules += _versioned("cddl", "cddl", r"cddl", "1.0 1.1", 65)
    rules += _versioned("cpl", "common", r"common public license", "1.0", 70)
    rules += _versioned("ipl", "ibm", r"ibm public license", "1.0", 70)
    rules += _versioned("afl", "academic", r"academic free license", "1.1 1.2 2.0 2.1 3.0", 70)
    rules += _versioned("osl", "open", r"open software license", "1.0 1.1 2.0 2.1 3.0", 70)
    rules += _versioned("artistic", "artistic", r"artistic license", "1.0 2.0", 70)
    rules += _versioned("lppl", "latex", r"latex project public license", "1.0 1.1 1.2 1.3", 70)
    rules += _versioned("ofl", "font", r"(?:sil )?open font license", "1.0 1.1", 70)
    rules += _versioned("ofl", "ofl", r"(?:sil )?ofl", "1.0 1.1", 55)
    rules += _versioned("boost", "boost", r"boost software license", "1.0", 70)
    rules += _versioned("python", "python", r"python(?: software foundation)? license", "2.0", 70)
    rules += _versioned("php", "php", r"php license", "3.0 3.01", 70)
    rules += _versioned("zend", "zend", r"zend engine license", "2.0", 70)
    rules += _versioned("cecill", "cecill", r"cecill", "1.0 1.1 2.0 2.1", 70)
    rules += _versioned("qpl", "q", r"q public license", "1.0", 70)
    rules += _versioned("sspl", "server", r"server side public license", "1.0", 70)
    rules += _versioned("elastic", "elastic", r"elastic license", "1.0 2.0", 70)
    rules += _versioned("bsl", "business", r"business source license", "1.0 1.1", 70)
    rules += _versioned("upl", "universal", r"universal permissive license", "1.0", 70)
    rules += _versioned("ecl", "educational", r"educational community license", "1.0 2.0", 70)
    rules += _versioned("nposl", "profit", r"non profit open software license", "3.0", 75)
    rules += _versioned("rpl", "reciprocal", r"reciprocal public license", "1.1 1.5", 70)
    rules += _versioned("odbl", "database", r"open (?:data commons open )?database license", "1.0", 70)
    rules += _versioned("odc-by", "commons", r"open data commons attribution license", "1.0", 70)
    rules += _versioned("pddl", "dedication", r"public domain dedication and license", "1.0", 70)
    rules += _versioned("cdla-permissive", "cdla", r"cdla permissive", "1.0 2.0", 70)
    rules += _versioned("cdla-sharing", "cdla", r"cdla sharing", "1.0", 70)
    rules += _versioned("polyform-noncommercial", "polyform", r"polyform noncommercial license", "1.0", 70)
    rules += _versioned("mulan", "mulan", r"mulan (?:permissive software|psl) license", "1.0 2.0", 70)
    # creative commons: each combination, by its letters and by its words
    words = {"by": "attribution", "nc": "non ?commercial", "sa": "share ?alike", "nd": "no ?deriv(?:ative)?s?(?: works)?"}
    for n, letters in enumerate(("by", "by nc", "by sa", "by nd", "by nc sa", "by nc nd")):
        spelt = " ".join(words[x] for x in letters.split())
        label, rank = "cc-" + letters.replace(" ", "-"), 70 + 2 * (len(letters.split()) - 1)
        for v in ("1.0", "2.0", "2.5", "3.0", "4.0"):
            number = v.replace(".", " ")
            rules.append(Signature(f"{label}-{v}", "cc", rank + 1, 0.95, f"cc {letters} {number}"))
            rules.append(Signature(f"{label}-{v}", "attribution", rank + 1, 0.95, f"(?:creative commons )?{spelt}(?: license)? {number}(?: international| unported| generic)?"))
        rules.append(Signature(label, "cc", rank, 0.8, f"cc {letters}"))
        rules.append(Signature(label, "commons", rank, 0.8, f"creative commons {spelt}"))
        rules.append(Signature(label, "creativecommons", rank, 0.9, f"creativecommons org licenses {letters}(?: [0-9] [0-9])?"))
    # names without versions
    rules += _named(60, 0.9, """
        mit | mit | (?:under|is|the)(?: the)? mit licen[cs]e
        mit | mit | mit licensed
        mit | expat | expat license
        x11 | x11 | x11 license
        bsd-0-clause | bsd | (?:0|zero) clause bsd(?: license)?
        bsd-2-clause | bsd | (?:2|two) clause (?:simplified )?bsd(?: license)?
        bsd-3-clause | bsd | (?:3|three) clause (?:new |revised )?bsd(?: license)?
        bsd-4-clause | bsd | (?:4|four) clause bsd(?: license)?
        bsd-2-clause | bsd | bsd 2 clause(?: license)?
        bsd-3-clause | bsd | bsd 3 clause(?: license)?
        bsd-4-clause | bsd | bsd 4 clause(?: license)?
        bsd-2-clause | simplified | simplified bsd license
        bsd-2-clause | freebsd | freebsd license
        bsd-3-clause | revised | (?:modified|revised|new) bsd license
        isc | isc | isc licen[cs]e
        zlib | zlib | zlib(?: libpng)? license
        libpng | libpng | libpng license
        unlicense | unlicense | (?:the|under the) unlicense
        wtfpl | wtfpl | wtfpl
        wtfpl | fuck | do what the fuck you want to public license
        cc0-1 | cc0 | cc0(?: 1 0)?(?: universal)?
        cc0-1 | zero | creative commons zero
        public-domain | domain | (?:in|into|to) the public domain
        public-domain | domain | public domain (?:dedication|mark|work)
        ncsa | ncsa | ncsa open source license
        openssl | openssl | openssl license
        postgresql | postgresql | postgresql licen[cs]e
        ms-pl | microsoft | microsoft public license
        ms-rl | microsoft | microsoft reciprocal license
        vim | vim | vim license
        w3c | w3c | w3c (?:software|document)(?: notice and)? license
        sleepycat | sleepycat | sleepycat license
        ruby | ruby | ruby license
        curl | curl | curl license
        unicode | unicode | unicode (?:inc )?license agreement
        hpnd | historical | historical permission notice and disclaimer
        ntp | ntp | ntp license
        beerware | beerware | beerware license
        ogl-uk-3 | government | open government licen[cs]e(?: v?3 0)?
        commons-clause | clause | commons clause
        cc-by-sa | sharealike | creative commons attribution sharealike
        bsl | buildout | buildout business license
        osi | osi | osi approved licen[cs]e
    """)  # fmt: skip
    # addresses and identifiers
    rules += _named(80, 0.95, """
        mit | opensource | opensource org licenses mit
        apache-2 | opensource | opensource org licenses apache 2 0
        bsd-2-clause | opensource | opensource org licenses bsd 2 clause
        bsd-3-clause | opensource | opensource org licenses bsd 3 clause
        isc | opensource | opensource org licenses isc
        gpl-2 | opensource | opensource org licenses gpl 2 0
        gpl-3 | opensource | opensource org licenses gpl 3 0
        mpl-2 | opensource | opensource org licenses mpl 2 0
        apache-2 | apache | apache org licenses license 2 0
        gpl | gnu | gnu org licenses gpl
        lgpl | gnu | gnu org licenses lgpl
        agpl | gnu | gnu org licenses agpl
        fdl | gnu | gnu org licenses fdl
        mpl-2 | mozilla | mozilla org mpl 2 0
        epl-2 | eclipse | eclipse org legal epl 2 0
        cc0-1 | creativecommons | creativecommons org publicdomain zero 1 0
        public-domain | creativecommons | creativecommons org publicdomain mark 1 0
        unlicense | unlicense | unlicense org
        boost-1 | boost | boost org license 1 0
    """)  # fmt: skip
    for ident in ("mit", "isc", "zlib", "unlicense", "wtfpl", "apache-2.0", "bsd-2-clause", "bsd-3-clause", "gpl-2.0", "gpl-3.0", "lgpl-2.1", "lgpl-3.0", "agpl-3.0", "mpl-2.0", "epl-1.0", "epl-2.0", "eupl-1.2", "cc0-1.0", "cc-by-4.0", "cc-by-sa-4.0", "bsl-1.0", "artistic-2.0", "ofl-1.1", "ncsa", "postgresql"):
        label = {"bsl-1.0": "boost-1"}.get(ident, ident if ident.startswith("cc-") else ident.removesuffix(".0"))
        rules.append(Signature(label, "spdx", 85, 1.0, "spdx license identifier " + ident.replace("-", " ").replace(".", " ") + "(?: only| or later)?"))
    rules += _named(30, 0.5, """
        proprietary | reserved | all rights reserved
        proprietary | proprietary | proprietary (?:and confidential|license|software)
        noncommercial | commercial | (?:for )?non commercial use only
        permission | permission | (?:used|reprinted|reproduced) (?:with|by) permission
        copyright-notice | copyright | copyright (?:c )?(?:19|20)[0-9]{2}
    """)  # fmt: skip
    return rules


RULES = signatures()


def spaced(text: Column) -> Column:
    """Words between single spaces, with one before and after; a single space for no words."""
    # lower() would make ASCII letters of these two signs
    safe = F.replace(F.replace(F.coalesce(text, F.lit("")), F.lit("K"), F.lit("Ⱡ")), F.lit("İ"), F.lit("Ⱡ"))
    core = F.trim(F.regexp_replace(F.lower(safe), NOT_A_WORD, " "))
    return F.when(core == "", F.lit(" ")).otherwise(F.concat(F.lit(" "), core, F.lit(" ")))


def _spaces(x: Column) -> Column:
    return F.length(x) - F.length(F.replace(x, F.lit(" ")))


def _phrase(line: Column, phrase: str) -> Column:
    """Number of places of a phrase, first and last start word; the phrase cannot overlap itself."""
    parts = F.split(line, f" {phrase}(?= )", -1)
    held = lambda p: F.struct(
        (F.size(p) - 1).cast("long").alias("n"),
        _spaces(F.get(p, F.lit(0))).cast("long").alias("first"),
        (_spaces(line) - 1 - (_spaces(F.element_at(p, -1)) - 1) - len(phrase.split())).cast("long").alias("last"),
    )
    return F.when(F.contains(line, F.lit(f" {phrase} ")), F.element_at(F.transform(F.array(parts), held), 1))


def _rule_table() -> Column:
    return F.array(*[F.struct(F.lit(i).alias("rule"), F.lit(r.keyword).alias("keyword"), F.lit(r.priority).alias("priority"), F.lit(r.score).alias("score"), F.lit(r.label).alias("label"), F.lit(f"(?<= ){r.pattern}(?= )").alias("pattern")) for i, r in enumerate(RULES)])


BLOCK = 128  # matches in a row whose places are summed up together
DETECTION = "struct<priority:int,length:int,order:int,start:int,end:int,label:string,score:double>"


def _bound(x: Column, then) -> Column:
    """``then(x)`` with x computed once."""
    return F.element_at(F.transform(F.array(x), then), 1)


def _running(numbers: Column) -> Column:
    """0 and the running sums; for short arrays, as each step copies what is there."""
    return F.aggregate(numbers, F.array(F.lit(0)), lambda acc, x: F.concat(acc, F.array(F.element_at(acc, -1) + x)))


def _blocks(x: Column) -> Column:
    return F.transform(F.sequence(F.lit(0), F.greatest(F.floor((F.size(x) - 1) / BLOCK).cast("int"), F.lit(0))), lambda k: F.slice(x, k * BLOCK + 1, BLOCK))


def _running_ends(numbers: Column) -> Column:
    """Running sums of a long array: sums of blocks first, then within each block."""

    def within(blocks: Column) -> Column:
        before = _running(F.transform(blocks, lambda b: F.aggregate(b, F.lit(0), lambda a, x: a + x)))
        joined = F.zip_with(blocks, F.slice(before, 1, F.size(blocks)), lambda b, s: F.transform(F.slice(_running(b), 2, F.size(b)), lambda v: v + s))
        return F.flatten(joined)

    return _bound(_blocks(numbers), within)


def _intervals(line: Column, rule: Column) -> Column:
    """All matches of a rule as detections with first and last place in the line."""

    def placed(found: Column) -> Column:
        steps = F.zip_with(F.slice(F.split(line, rule["pattern"], -1), 1, F.size(found)), found, lambda b, m: F.length(b) + F.length(m))
        one = lambda m, end: F.struct(rule["priority"].alias("priority"), F.length(m).alias("length"), (-rule["rule"]).alias("order"), (end - F.length(m)).alias("start"), end.alias("end"), rule["label"].alias("label"), rule["score"].alias("score"))
        return F.zip_with(found, _running_ends(steps), one)

    found = F.regexp_extract_all(line, rule["pattern"], F.lit(0))
    return _bound(found, lambda m: F.when(F.size(m) > 0, placed(m)).otherwise(F.array().cast(f"array<{DETECTION}>")))


def _not_contained(every: Column) -> Column:
    """The detections that no better one contains. Sorted by start, the longer and better first, whatever contains one comes before
    it and is still open where it starts; so only the open ones are kept in hand, block by block."""
    rank = lambda d: F.struct(d["priority"].alias("p"), d["length"].alias("l"), d["order"].alias("o"))
    key = lambda d: F.struct(d["start"].alias("a"), (-d["end"]).alias("b"), (-d["priority"]).alias("c"), (-d["order"]).alias("d"), d.alias("it"))
    ordered = F.transform(F.array_sort(F.transform(every, key)), lambda k: k["it"])
    none = F.array().cast(f"array<{DETECTION}>")

    def step(acc: Column, d: Column) -> Column:
        open_ = F.filter(acc["open"], lambda e: e["end"] > d["start"])
        lost = F.exists(open_, lambda e: (e["end"] >= d["end"]) & (rank(e) > rank(d)))
        return F.struct(F.concat(open_, F.array(d)).alias("open"), F.when(lost, acc["kept"]).otherwise(F.concat(acc["kept"], F.array(d))).alias("kept"))

    def block(acc: Column, some: Column) -> Column:
        done = F.aggregate(some, F.struct(acc["open"].alias("open"), none.alias("kept")), step)
        return _bound(done, lambda x: F.struct(x["open"].alias("open"), F.concat(acc["kept"], F.array(x["kept"])).alias("kept")))

    empty = F.struct(none.alias("open"), F.array().cast(f"array<array<{DETECTION}>>").alias("kept"))
    return _bound(ordered, lambda x: F.flatten(F.aggregate(_blocks(x), empty, block, lambda acc: acc["kept"])))


def detect(line: Column, words: Column) -> Column:
    """Detections that no better one contains."""
    keywords = F.array(*[F.lit(k) for k in sorted({r.keyword for r in RULES})])
    hits = F.array_intersect(keywords, words)
    every = F.flatten(F.transform(F.array(hits), lambda h: F.flatten(F.transform(F.filter(_rule_table(), lambda r: F.array_contains(h, r["keyword"])), lambda r: _intervals(line, r)))))
    return _bound(every, lambda x: F.when(F.size(x) < 2, x).otherwise(_not_contained(x)))


def scan(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """One row per document: doc_id, n_words, the places of the base phrases, and ``found``, the detections that stay
    (label, score, start, end in the line of words)."""
    lined = docs.select(F.col(id_col).alias("doc_id"), spaced(F.col(text_col)).alias("_line"))
    base = F.array(*[_phrase(F.col("_line"), p) for p, _ in BASE])
    return lined.select(
        "doc_id", (_spaces(F.col("_line")) - 1).cast("long").alias("n_words"), base.alias("base"), detect(F.col("_line"), F.split("_line", " ")).alias("found")
    )


def digest_columns(scanned: DataFrame) -> DataFrame:
    """The contract's columns: numbers, first and last place, labels and the best score."""
    there = F.filter("base", lambda x: x.isNotNull())
    names = F.array(*[F.lit(label) for _, label in BASE])
    base_labels = F.filter(F.transform(names, lambda x, i: F.when(F.get("base", i).isNotNull(), x)), lambda x: x.isNotNull())
    labels = F.concat(base_labels, F.transform("found", lambda d: d["label"]))
    line = lambda x: F.array_join(F.array_sort(F.array_distinct(x)), ",")
    best = F.array_max(F.transform("found", lambda d: d["score"]))
    return scanned.select(
        "doc_id", "n_words",
        F.aggregate(there, F.lit(0).cast("long"), lambda a, x: a + x["n"]).alias("n_base"),
        F.array_min(F.transform(there, lambda x: x["first"])).alias("first_word"),
        F.array_max(F.transform(there, lambda x: x["last"])).alias("last_word"),
        line(base_labels).alias("base_labels"), line(labels).alias("labels"),
        F.when(F.size(there) > 0, 1.0).otherwise(F.coalesce(best, F.lit(0.0))).alias("score"),
    )
