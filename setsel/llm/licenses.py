"""License scans: ordered signature rules behind a keyword prefilter, overlaps resolved by priority and containment.

A text is scanned as its sequence of words (A-Z lower-cased; letters, digits and everything above ASCII are word
characters), joined by single spaces, so a rule is a regular expression over words. Rules are ordered from the most to
the least specific. A rule runs only on texts that hold its keyword; the whole scan only on texts that hold one of a few
anchors. A detection inside the interval of one with a higher rank, or inside a longer one of the same rank, is
suppressed. Everything is one projection of built-in functions: no shuffle, no join, no Python on the executors.

The base phrases are rules of their own that are counted at all their places and never suppressed.

Null and empty texts have no words, no labels and score 0. Repeated rows keep a row each; an empty table gives no rows.
Columns of the input other than those named in `columns` are not read.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import LOWER, UPPER

#: Characters between words (fixed value): ASCII that is neither digit nor letter.
BREAK = r"\x00-\x2F\x3A-\x40\x5B-\x60\x7B-\x7F"
#: Matches that one running sum goes over; more are summed chunk by chunk.
CHUNK = 512
#: Phrases whose every place counts, and their labels (fixed values).
BASE = [("gnu general public license", "gpl"), ("apache license", "apache"), ("cc by", "cc-by"), ("mit license", "mit")]
#: Each rule's keyword, or what its expression can't do without, holds one of these; texts without any of them, and without "cc by", aren't scanned.
ANCHORS = ["licen", "gpl", "commons", "permission", "redistribution", "public domain", "spdx", "rights reserved", "proprietary", "zero clause bsd"]


def _version(v: str) -> str:
    """A version such as 2.0 as words: an optional 'version' or 'v', then the digits, a last 0 being optional."""
    head, _, tail = v.partition(".")
    return rf"(?:(?:version|v) )?v?{head}" + (r"(?: 0)?" if tail in ("", "0") else f" {tail}")


def rules() -> list[tuple[str, str, str, float]]:
    """(label, keyword, regular expression over words, confidence), the most specific first."""
    out: list[tuple[str, str, str, float]] = []

    def add(label: str, keyword: str, regex: str, sure: float) -> None:
        out.append((label, keyword, regex, sure))

    # 1. Passages of the license texts themselves
    add("mit", "permission is hereby granted", "permission is hereby granted free of charge to any person obtaining a copy of this software", 1.0)
    add("bsl-boost-1.0", "permission is hereby granted", "permission is hereby granted free of charge to any person or organization obtaining a copy", 1.0)
    add("isc", "permission to use", "permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee is hereby granted", 1.0)
    add("postgresql", "permission to use", "permission to use copy modify and distribute this software and its documentation for any purpose without fee", 1.0)
    add("zlib", "permission is granted", "permission is granted to anyone to use this software for any purpose including commercial applications", 1.0)
    add("bsd-4-clause", "redistribution and use", "redistribution and use in source and binary forms (?:\\S+ ){0,80}?all advertising materials mentioning features", 1.0)
    add("bsd-3-clause", "redistribution and use", "redistribution and use in source and binary forms (?:\\S+ ){0,120}?neither the names? of", 1.0)
    add("bsd-2-clause", "redistribution and use", "redistribution and use in source and binary forms with or without modification are permitted", 0.9)
    add("apache-2.0", "licensed under the apache", "licensed under the apache license version 2 0 the license you may not use this file except in compliance", 1.0)
    add("unlicense", "public domain", "this is free and unencumbered software released into the public domain", 1.0)
    add("gpl-notice", "gnu general public license", "(?:under the terms of|redistribute it and or modify it under the terms of) the gnu general public license", 0.95)
    add("ofl-1.1", "font software is licensed", "this font software is licensed under the sil open font license version 1 1", 1.0)
    add("commons-clause", "commons clause", "commons clause license condition", 0.95)

    # 2. SPDX identifiers, given by name
    for name in (
        "gpl 2 0 only", "gpl 2 0 or later", "gpl 3 0 only", "gpl 3 0 or later", "lgpl 2 1 only", "lgpl 2 1 or later", "lgpl 3 0 only", "lgpl 3 0 or later",
        "agpl 3 0 only", "agpl 3 0 or later", "apache 2 0", "mit 0", "mit", "bsd 2 clause", "bsd 3 clause", "bsd 4 clause", "mpl 2 0", "epl 2 0", "isc",
        "cc0 1 0", "cc by 4 0", "cc by sa 4 0", "cc by nc 4 0", "unlicense", "0bsd", "bsl 1 0", "zlib", "eupl 1 2", "artistic 2 0", "cddl 1 0",
    ):
        add("spdx:" + name.replace(" ", "-"), "spdx license identifier", f"spdx license identifier {name}", 1.0)

    # 3. Families by version; "or later" before the plain version
    later = r" (?:or(?: at your option)?(?: any)? later|or newer|plus)(?: version)?"
    for label, keyword, name, versions in (
        ("agpl", "affero", r"(?:gnu )?affero general public licen[sc]e", "1.0 3.0"),
        ("agpl", "agpl", "agpl", "1.0 3.0"),
        ("lgpl", "lesser general public", r"(?:gnu )?lesser general public licen[sc]e", "2.0 2.1 3.0"),
        ("lgpl", "library general public", r"(?:gnu )?library general public licen[sc]e", "2.0 2.1"),
        ("lgpl", "lgpl", "lgpl", "2.0 2.1 3.0"),
        ("gfdl", "free documentation licen", r"(?:gnu )?free documentation licen[sc]e", "1.1 1.2 1.3"),
        ("gpl", "general public licen", r"(?:gnu )?general public licen[sc]e", "1.0 2.0 3.0"),
        ("gpl", "gpl", r"(?:gnu )?gpl", "1.0 2.0 3.0"),
    ):
        for v in versions.split():
            add(f"{label}-{v}-or-later", keyword, f"{name} {_version(v)}{later}", 0.95)
            add(f"{label}-{v}", keyword, f"{name} {_version(v)}", 0.9)
    for label, keyword, name, versions in (
        ("apache", "apache licen", r"apache(?: software)? licen[sc]e", "1.0 1.1 2.0"),
        ("mpl", "mozilla public licen", r"mozilla public licen[sc]e", "1.0 1.1 2.0"),
        ("epl", "eclipse public licen", r"eclipse public licen[sc]e", "1.0 2.0"),
        ("cpl", "common public licen", r"common public licen[sc]e", "0.5 1.0"),
        ("cddl", "development and distribution licen", r"common development and distribution licen[sc]e", "1.0 1.1"),
        ("eupl", "european union public licen", r"european union public licen[sc]e", "1.0 1.1 1.2"),
        ("osl", "open software licen", r"open software licen[sc]e", "1.0 1.1 2.0 2.1 3.0"),
        ("afl", "academic free licen", r"academic free licen[sc]e", "1.1 1.2 2.0 2.1 3.0"),
        ("artistic", "artistic licen", r"artistic licen[sc]e", "1.0 2.0"),
        ("apsl", "apple public source licen", r"apple public source licen[sc]e", "1.0 1.1 1.2 2.0"),
        ("lppl", "project public licen", r"latex project public licen[sc]e", "1.0 1.1 1.2 1.3"),
        ("ofl", "open font licen", r"(?:sil )?open font licen[sc]e", "1.0 1.1"),
        ("odbl", "open database licen", r"open database licen[sc]e", "1.0"),
        ("php", "php licen", r"php licen[sc]e", "3.0 3.01"),
        ("python", "python licen", r"python licen[sc]e", "2.0"),
        ("zpl", "zope public licen", r"zope public licen[sc]e", "1.1 2.0 2.1"),
        ("qpl", "q public licen", r"q public licen[sc]e", "1.0"),
        ("npl", "netscape public licen", r"netscape public licen[sc]e", "1.0 1.1"),
        ("sspl", "server side public licen", r"server side public licen[sc]e", "1.0"),
        ("busl", "business source licen", r"business source licen[sc]e", "1.0 1.1"),
        ("elastic", "elastic licen", r"elastic licen[sc]e", "1.0 2.0"),
        ("ecl", "educational community licen", r"educational community licen[sc]e", "1.0 2.0"),
        ("upl", "universal permissive licen", r"universal permissive licen[sc]e", "1.0"),
        ("mulan", "mulan permissive", r"mulan permissive software licen[sc]e", "1.0 2.0"),
        ("cecill", "cecill licen", r"cecill(?: free software)? licen[sc]e(?: agreement)?", "1.0 1.1 2.0 2.1"),
    ):
        for v in versions.split():
            add(f"{label}-{v}", keyword, f"{name} {_version(v)}", 0.9)

    # 4. Creative Commons: the longer combinations first, each by version and then without
    for short, long in (
        ("by nc sa", r"attribution non ?commercial share ?alike"), ("by nc nd", r"attribution non ?commercial no deriv(?:ative)?s?(?: works)?"),
        ("by sa", r"attribution share ?alike"), ("by nd", r"attribution no deriv(?:ative)?s?(?: works)?"), ("by nc", r"attribution non ?commercial"), ("by", "attribution"),
    ):
        label = "cc-" + short.replace(" ", "-")
        for v in ("1.0", "2.0", "2.5", "3.0", "4.0"):
            add(f"{label}-{v}", f"cc {short}", f"cc {short} {_version(v)}", 0.95)
            add(f"{label}-{v}", "creative commons", f"creative commons {long} {_version(v)}", 0.95)
        if short != "by":
            add(label, f"cc {short}", f"cc {short}", 0.8)
        add(label, "creative commons", f"creative commons {long}", 0.8)
    add("cc0-1.0", "commons", r"(?:creative commons )?(?:cc0|zero)(?: 1 0)?(?: universal)?(?: public domain dedication)?(?= |$)", 0.8)

    # 5. Names alone
    for label, keyword, regex in (
        ("agpl", "affero", r"(?:gnu )?affero general public licen[sc]e"), ("lgpl", "lesser general public", r"(?:gnu )?lesser general public licen[sc]e"),
        ("gfdl", "free documentation licen", r"(?:gnu )?free documentation licen[sc]e"), ("agpl", "agpl", r"agpl(?:v[13])?"), ("lgpl", "lgpl", r"lgpl(?:v[23])?"),
        ("gpl", "gpl", r"gpl(?:v[123])?"), ("mit-0", "mit no attribution", r"mit no attribution licen[sc]e"), ("mit", "mit licen", r"(?:mit|mit x11|mit expat) licen[sc]e"),
        ("x11", "x11 licen", r"x11 licen[sc]e"), ("bsd-2-clause", "bsd", r"(?:simplified|freebsd|2 clause|two clause) bsd(?: style)? licen[sc]e"),
        ("bsd-3-clause", "bsd", r"(?:new|modified|revised|3 clause|three clause) bsd(?: style)? licen[sc]e"), ("bsd-4-clause", "bsd", r"(?:original|4 clause|four clause) bsd(?: style)? licen[sc]e"),
        ("0bsd", "zero clause bsd", r"zero clause bsd(?: licen[sc]e)?"), ("bsd", "bsd", r"bsd(?: style)? licen[sc]e"), ("isc", "isc licen", r"isc licen[sc]e"),
        ("zlib", "zlib", r"zlib(?: libpng)? licen[sc]e"), ("boost-1.0", "boost software licen", r"boost software licen[sc]e"), ("wtfpl", "public licen", r"do what the fuck you want to public licen[sc]e"),
        ("openssl", "openssl licen", r"openssl licen[sc]e"), ("vim", "vim licen", r"vim licen[sc]e"), ("ruby", "ruby licen", r"ruby licen[sc]e"), ("json", "json licen", r"json licen[sc]e"),
        ("ms-pl", "microsoft public licen", r"microsoft public licen[sc]e"), ("ms-rl", "microsoft reciprocal licen", r"microsoft reciprocal licen[sc]e"), ("w3c", "w3c", r"w3c software(?: notice and)? licen[sc]e"),
        ("ncsa", "ncsa open source licen", r"(?:university of illinois )?ncsa open source licen[sc]e"), ("psf", "python software foundation licen", r"python software foundation licen[sc]e"),
        ("public-domain", "public domain", r"(?:released|placed|dedicated) (?:in|into|to) the public domain"), ("all-rights-reserved", "rights reserved", r"all rights reserved"),
        ("proprietary", "proprietary", r"proprietary (?:and confidential|software|licen[sc]e)"), ("mpl", "mozilla public licen", r"mozilla public licen[sc]e"),
        ("epl", "eclipse public licen", r"eclipse public licen[sc]e"), ("artistic", "artistic licen", r"artistic licen[sc]e"), ("ofl", "open font licen", r"(?:sil )?open font licen[sc]e"),
        ("creative-commons", "creative commons", r"creative commons(?: licen[sc]e)?"), ("apache", "apache licen", r"apache(?: software)? licen[sc]e"), ("gpl", "general public licen", r"(?:gnu )?general public licen[sc]e"),
    ):
        add(label, keyword, regex, 0.6)
    return out


def words_joined(text: Column) -> Column:
    """The words in lower case, a space before, between and after them; one space where there is none."""
    return F.concat(F.lit(" "), F.ltrim(F.regexp_replace(F.translate(F.concat(F.lit(" "), text, F.lit(" ")), UPPER, LOWER), f"[{BREAK}]+", " ")))


def _let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with the value computed once."""
    return F.transform(F.array(value), body)[0]


def _places(norm: Column, regex: Column) -> Column:
    """array<struct<s, e>>: the word intervals of a regular expression's matches in words_joined().

    A match starts at the number of spaces before it, less one. The running sums are taken in chunks of CHUNK matches, so
    the work for a text with very many matches grows nearly in proportion to them.
    """
    spaces = lambda x: F.length(x) - F.length(F.replace(x, F.lit(" "), F.lit("")))
    none = F.array().cast("array<struct<s:int,e:int>>")

    def inside(chunk: Column, at: Column) -> Column:
        return F.aggregate(
            chunk, F.struct(at.alias("at"), none.alias("out")),
            lambda acc, x: F.struct(
                (acc["at"] + x["g"] + x["m"]).alias("at"),
                F.array_append(acc["out"], F.struct((acc["at"] + x["g"]).alias("s"), (acc["at"] + x["g"] + x["m"] + 1).alias("e"))).alias("out"),
            ),
            lambda acc: acc["out"],
        )

    def summed(steps: Column) -> Column:
        chunks = F.transform(F.sequence(F.lit(0), F.floor((F.size(steps) - 1) / CHUNK).cast("int")), lambda c: F.slice(steps, c * CHUNK + 1, F.lit(CHUNK)))
        total = lambda chunk: F.aggregate(chunk, F.lit(0), lambda acc, x: acc + x["g"] + x["m"])
        start = lambda totals, i: F.aggregate(F.slice(totals, F.lit(1), i), F.lit(-1), lambda acc, x: acc + x)
        many = _let(chunks, lambda cs: _let(F.transform(cs, total), lambda totals: F.flatten(F.transform(cs, lambda c, i: inside(c, start(totals, i))))))
        return F.when(F.size(steps) == 0, none).when(F.size(steps) <= CHUNK, inside(steps, F.lit(-1))).otherwise(many)

    steps = _let(F.regexp_extract_all(norm, regex, F.lit(0)), lambda found: F.zip_with(
        found, F.slice(F.split(norm, regex), F.lit(1), F.size(found)), lambda m, g: F.struct(spaces(g).alias("g"), spaces(m).alias("m")),
    ))
    return _let(steps, summed)


def _bounded(regex: str) -> str:
    return f"(?<= )(?:{regex})(?= )"


def scan(docs: DataFrame, columns: tuple[str, ...] = ("doc_id",), given: list[tuple[str, str, str, float]] | None = None) -> DataFrame:
    """`columns`, n_words, n_base, first_word, last_word, base_labels, labels, score, n_hits (detections that survive)."""
    ruled = rules() if given is None else given
    text = F.coalesce(F.col("text"), F.lit(""))
    low = F.lower(text)
    gate = F.lit(False)
    for a in ANCHORS if given is None else []:
        gate = gate | F.contains(low, F.lit(a.split()[0]))
    gate = gate | (F.contains(low, F.lit("cc")) & low.rlike(f"cc[{BREAK}]+by")) | F.lit(given is not None)
    base = docs.select(*columns, F.regexp_count(text, F.lit(f"[^{BREAK}]+")).cast("long").alias("n_words"), F.when(gate, words_joined(text)).alias("_norm"))
    by_keyword: dict[str, list[Column]] = {}
    for i, (a, k, r, c) in enumerate(ruled):
        by_keyword.setdefault(k, []).append(F.struct(F.lit(i).alias("rank"), F.lit(a).alias("label"), F.lit(_bounded(r)).alias("regex"), F.lit(c).alias("sure")))
    bank = F.array(*[F.struct(F.lit(f" {k}").alias("keyword"), F.array(*own).alias("rules")) for k, own in by_keyword.items()])
    norm = F.col("_norm")

    def labelled(phrase: str, label: str) -> Column:
        places = F.when(F.contains(norm, F.lit(f" {phrase} ")), _places(norm, F.lit(_bounded(phrase)))).otherwise(F.array().cast("array<struct<s:int,e:int>>"))
        return F.transform(places, lambda x: F.struct(x["s"].alias("s"), F.lit(label).alias("label")))

    own = F.array(*[labelled(p, a) for p, a in BASE])
    near = F.flatten(F.transform(F.filter(bank, lambda k: F.contains(norm, k["keyword"])), lambda k: k["rules"]))
    hits = F.flatten(F.transform(
        near,
        lambda r: F.transform(_places(norm, r["regex"]), lambda x: F.struct(x["s"].alias("s"), (-x["e"]).alias("e"), r["rank"].alias("rank"), r["label"].alias("label"), r["sure"].alias("sure"))),
    ))
    none = F.struct(F.array().cast("array<struct<e:int,rank:int>>").alias("open"), F.array().cast("array<string>").alias("labels"), F.lit(0.0).alias("score"), F.lit(0).alias("n"))

    def step(acc: Column, x: Column) -> Column:
        # sorted by start, then the longest, then the rank: an interval that contains this one came before
        still = F.filter(acc["open"], lambda o: o["e"] > x["s"])
        inside = F.exists(still, lambda o: (o["e"] >= -x["e"]) & (o["rank"] <= x["rank"]))
        return F.when(inside, F.struct(still.alias("open"), acc["labels"].alias("labels"), acc["score"].alias("score"), acc["n"].alias("n"))).otherwise(
            F.struct(
                F.array_append(still, F.struct((-x["e"]).alias("e"), x["rank"].alias("rank"))).alias("open"), F.array_union(acc["labels"], F.array(x["label"])).alias("labels"),
                F.greatest(acc["score"], x["sure"]).alias("score"), (acc["n"] + 1).alias("n"),
            )
        )

    seen = base.withColumn("_own", F.when(norm.isNotNull(), F.flatten(own))).withColumn("_all", F.when(norm.isNotNull(), F.aggregate(F.sort_array(hits), none, step))).drop("_norm")
    own_labels = F.coalesce(F.array_sort(F.array_distinct(F.transform("_own", lambda x: x["label"]))), F.array().cast("array<string>"))
    every = F.array_sort(F.array_union(own_labels, F.coalesce(F.col("_all.labels"), F.array().cast("array<string>"))))
    return seen.select(
        *columns, "n_words", F.coalesce(F.size("_own"), F.lit(0)).cast("long").alias("n_base"), F.array_min(F.transform("_own", lambda x: x["s"])).cast("long").alias("first_word"),
        F.array_max(F.transform("_own", lambda x: x["s"])).cast("long").alias("last_word"), F.array_join(own_labels, ",").alias("base_labels"), F.array_join(every, ",").alias("labels"),
        F.coalesce(F.greatest(F.col("_all.score"), F.when(F.size("_own") > 0, F.lit(0.5)).otherwise(F.lit(0.0))), F.lit(0.0)).alias("score"), F.coalesce(F.col("_all.n"), F.lit(0)).cast("long").alias("n_hits"),
    )
