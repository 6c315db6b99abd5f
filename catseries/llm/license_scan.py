"""License detection by ordered signature rules, in DataFrame functions only."""

from __future__ import annotations

import json
from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

WORD = "[0-9A-Za-z\\x{80}-\\x{10FFFF}]+"
_SEPARATORS = "[^0-9A-Za-z\\x{80}-\\x{10FFFF}]+"
_GAP = "[\\x00-\\x2F\\x3A-\\x60\\x7B-\\x7F]+"
#: What a grant says before 'under' or 'by'; the name after it need not hold the word license.
GRANTS = "licensed|licenced|released|distributed|available|published|provided|covered|offered|used|shared"
#: Phrases whose places are counted, with their labels: fixed values.
BASE = [("under the mit license", "mit"), ("apache license version 2", "apache-2"), ("cc by nc", "cc-by-nc")]

#: label, keyword that every match holds, name as a regex over single-spaced lower-case words.
FAMILIES = [
    ("mit", "mit", "(?:expat )?mit(?: x11| expat)?"),
    ("mit-0", "mit", "mit (?:0|no attribution)"),
    ("apache-2", "apache", "apache(?: software)?(?: license| licence)?(?: version| v)? ?2(?: 0)?"),
    ("apache-1.1", "apache", "apache(?: software)?(?: license| licence)?(?: version| v)? ?1 1"),
    ("apache-1.0", "apache", "apache(?: software)?(?: license| licence)?(?: version| v)? ?1 0"),
    ("gpl-2.0", "gpl", "(?:gnu )?gpl(?: version| v)? ?v?2(?: 0)?"),
    ("gpl-3.0", "gpl", "(?:gnu )?gpl(?: version| v)? ?v?3(?: 0)?"),
    ("gpl-2.0", "general public", "(?:gnu )?general public licen[cs]e(?: gpl)?(?: version| v)? ?v?2(?: 0)?"),
    ("gpl-3.0", "general public", "(?:gnu )?general public licen[cs]e(?: gpl)?(?: version| v)? ?v?3(?: 0)?"),
    ("gpl", "general public", "(?:gnu )?general public licen[cs]e"),
    ("lgpl-2.1", "lgpl", "(?:gnu )?lgpl(?: version| v)? ?v?2 1"),
    ("lgpl-3.0", "lgpl", "(?:gnu )?lgpl(?: version| v)? ?v?3(?: 0)?"),
    ("lgpl-2.1", "lesser", "(?:gnu )?lesser general public licen[cs]e(?: version| v)? ?v?2 1"),
    ("lgpl-3.0", "lesser", "(?:gnu )?lesser general public licen[cs]e(?: version| v)? ?v?3(?: 0)?"),
    ("lgpl", "lesser", "(?:gnu )?lesser general public licen[cs]e"),
    ("agpl-3.0", "affero", "(?:gnu )?affero general public licen[cs]e(?:(?: version| v)? ?v?3(?: 0)?)?"),
    ("agpl-3.0", "agpl", "(?:gnu )?agpl(?: version| v)? ?v?3(?: 0)?"),
    ("bsd-2", "bsd", "(?:simplified|2 clause|two clause) bsd|bsd (?:2|two) clause"),
    ("bsd-3", "bsd", "(?:new|modified|revised|3 clause|three clause) bsd|bsd (?:3|three) clause"),
    ("bsd-4", "bsd", "(?:original|old|4 clause|four clause) bsd|bsd (?:4|four) clause"),
    ("0bsd", "bsd", "0bsd|zero clause bsd|bsd zero clause"),
    ("mpl-2.0", "mozilla", "mozilla public licen[cs]e(?: version| v)? ?v?2(?: 0)?"),
    ("mpl-1.1", "mozilla", "mozilla public licen[cs]e(?: version| v)? ?v?1 1"),
    ("epl-1.0", "eclipse", "eclipse public licen[cs]e(?: version| v)? ?v?1(?: 0)?"),
    ("epl-2.0", "eclipse", "eclipse public licen[cs]e(?: version| v)? ?v?2(?: 0)?"),
    ("cddl-1.0", "distribution", "common development and distribution licen[cs]e"),
    ("cpl-1.0", "common public", "common public licen[cs]e"),
    ("isc", "isc", "isc"),
    ("zlib", "zlib", "zlib(?: libpng)?"),
    ("bsl-1.0", "boost", "boost software licen[cs]e(?:(?: version| v)? ?1 0)?"),
    ("artistic-2.0", "artistic", "artistic licen[cs]e(?: version| v)? ?2(?: 0)?"),
    ("artistic-1.0", "artistic", "artistic licen[cs]e(?: version| v)? ?1(?: 0)?"),
    ("unlicense", "unlicense", "(?:the )?unlicense"),
    ("wtfpl", "public licen", "do what the fuck you want to public licen[cs]e"),
    ("cc0", "cc0", "cc0(?: 1 0)?"),
    ("cc0", "zero", "creative commons zero(?: v? ?1 0)?"),
    ("cc-by", "cc", "cc by(?: [1-4] 0)?"),
    ("cc-by-sa", "cc", "cc by sa(?: [1-4] 0)?"),
    ("cc-by-nd", "cc", "cc by nd(?: [1-4] 0)?"),
    ("cc-by-nc", "cc", "cc by nc(?: [1-4] 0)?"),
    ("cc-by-nc-sa", "cc", "cc by nc sa(?: [1-4] 0)?"),
    ("cc-by-nc-nd", "cc", "cc by nc nd(?: [1-4] 0)?"),
    ("cc-by", "creative", "creative commons attribution(?: [1-4] 0)?"),
    ("cc-by-sa", "creative", "creative commons attribution share ?alike(?: [1-4] 0)?"),
    ("cc-by-nc", "creative", "creative commons attribution non ?commercial(?: [1-4] 0)?"),
    ("cc-by-nd", "creative", "creative commons attribution no ?deriv(?:ative)?s(?: [1-4] 0)?"),
    ("public-domain", "domain", "public domain"),
    ("ofl-1.1", "font", "(?:sil )?open font licen[cs]e(?:(?: version| v)? ?1 1)?"),
    ("odbl", "database", "open database licen[cs]e"),
    ("python-2.0", "python", "python software foundation"),
    ("python-2.0", "psf", "psf"),
    ("php-3.0", "php", "php(?: version)? 3(?: 0)?"),
    ("ruby", "ruby", "ruby"),
    ("eupl-1.2", "european", "european union public licen[cs]e(?:(?: version| v)? ?1 2)?"),
    ("ms-pl", "microsoft", "microsoft public licen[cs]e"),
    ("ms-rl", "microsoft", "microsoft reciprocal licen[cs]e"),
    ("osl-3.0", "open software", "open software licen[cs]e(?: version| v)? ?3(?: 0)?"),
    ("afl-3.0", "academic", "academic free licen[cs]e(?: version| v)? ?3(?: 0)?"),
    ("proprietary", "rights", "all rights reserved"),
]
#: Sentences of license texts and notices: label, words that every match holds, sentence as a regex over single-spaced lower-case words.
BODIES = [
    ("mit", "permission is hereby granted", "permission is hereby granted free of charge to any person obtaining a copy of this software and associated documentation files"),
    ("mit", "this permission notice shall", "the above copyright notice and this permission notice shall be included in all copies or substantial portions of the software"),
    ("mit", "to deal in the software", "to deal in the software without restriction including without limitation the rights to use copy modify merge publish distribute sublicense and or sell"),
    ("bsl-1.0", "permission is hereby granted", "permission is hereby granted free of charge to any person or organization obtaining a copy of the software and accompanying documentation covered by this license"),
    ("isc", "fee is hereby granted", "permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee is hereby granted provided that"),
    ("0bsd", "fee is hereby granted", "permission to use copy modify and(?: or)? distribute this software for any purpose with or without fee is hereby granted the software is provided"),
    ("postgresql", "agreement is hereby granted", "permission to use copy modify and distribute this software and its documentation for any purpose without fee and without a written agreement is hereby granted"),
    ("bsd", "redistribution and use", "redistribution and use in source and binary forms with or without modification are permitted provided that the following conditions are met"),
    ("bsd", "redistributions of source code", "redistributions of source code must retain the above copyright notice this list of conditions and the following disclaimer"),
    ("bsd-3", "used to endorse or promote", "neither the names? of (?:[^ ]+ ){1,12}may be used to endorse or promote products derived from this software"),
    ("bsd-4", "advertising materials mentioning", "all advertising materials mentioning features or use of this software must display the following acknowledge?ment"),
    ("apache-2", "except in compliance with", "you may not use this file except in compliance with the license"),
    ("apache-2", "required by applicable law", "unless required by applicable law or agreed to in writing software distributed under the license is distributed on an as is basis"),
    ("apache-2", "apache org licenses", "http www apache org licenses license 2 0"),
    ("apache-1.1", "includes software developed by", "this product includes software developed by the apache software foundation"),
    ("openssl", "includes software developed by", "this product includes software developed by the openssl project"),
    ("gpl-2.0", "free software", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 2"),
    ("gpl-3.0", "free software", "this program is free software you can redistribute it and or modify it under the terms of the gnu general public license as published by the free software foundation either version 3"),
    ("gpl", "verbatim copies", "everyone is permitted to copy and distribute verbatim copies of this license document but changing it is not allowed"),
    ("lgpl-2.1", "free software", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 2 1"),
    ("lgpl-3.0", "free software", "this library is free software you can redistribute it and or modify it under the terms of the gnu lesser general public license as published by the free software foundation either version 3"),
    ("agpl-3.0", "free software", "this program is free software you can redistribute it and or modify it under the terms of the gnu affero general public license"),
    ("gfdl", "free documentation", "permission is granted to copy distribute and or modify this document under the terms of the gnu free documentation license"),
    ("mpl-2.0", "source code form", "this source code form is subject to the terms of the mozilla public license v 2 0"),
    ("mpl-2.0", "copy of the mpl", "if a copy of the mpl was not distributed with this file you can obtain one at"),
    ("mpl-1.1", "contents of this file", "the contents of this file are subject to the mozilla public license version 1 1"),
    ("cddl-1.0", "contents of this file", "the contents of this file are subject to the terms of the common development and distribution license"),
    ("epl-1.0", "accompanying materials", "this program and the accompanying materials are made available under the terms of the eclipse public license v(?:ersion)? ?1 0"),
    ("epl-2.0", "accompanying materials", "this program and the accompanying materials are made available under the terms of the eclipse public license v(?:ersion)? ?2 0"),
    ("zlib", "arising from the use", "in no event will the authors be held liable for any damages arising from the use of this software"),
    ("zlib", "altered source versions", "altered source versions must be plainly marked as such and must not be misrepresented as being the original software"),
    ("unlicense", "free and unencumbered", "this is free and unencumbered software released into the public domain"),
    ("wtfpl", "the fuck", "you just do what the fuck you want to"),
    ("beerware", "whatever you want", "as long as you retain this notice you can do whatever you want with this stuff"),
    ("cc0", "neighboring rights", "waived all copyright and related or neighboring rights"),
    ("cc-by", "creative commons", "this work is licensed under (?:a|the) creative commons attribution(?: [1-4] 0)?(?: international)? license"),
    ("cc-by-sa", "creative commons", "this work is licensed under (?:a|the) creative commons attribution share ?alike(?: [1-4] 0)?(?: international)? license"),
    ("cc-by-nc", "creative commons", "this work is licensed under (?:a|the) creative commons attribution non ?commercial(?: [1-4] 0)?(?: international)? license"),
    ("python-2.0", "psf is making", "psf is making python available to licensee on an as is basis"),
    ("ofl-1.1", "font software", "this font software is licensed under the sil open font license version 1 1"),
    ("artistic-1.0", "semblance of artistic control", "the copyright holder maintains some semblance of artistic control over the development of the package"),
    ("x11", "used in advertising", "shall not be used in advertising or otherwise to promote the sale use or other dealings in this software without prior written authorization"),
    ("json", "not evil", "the software shall be used for good not evil"),
    ("ms-pl", "accompanying software", "this license governs use of the accompanying software if you use the software you accept this license"),
    ("ftl", "freetype project", "portions of this software are copyright (?:[^ ]+ ){1,4}the freetype project"),
    ("proprietary", "strictly prohibited", "unauthorized copying of this file via any medium is strictly prohibited"),
    ("proprietary", "confidential and proprietary", "this software is the confidential and proprietary information of"),
    ("proprietary", "may be reproduced", "no part of this (?:publication|document|software) may be reproduced (?:[^ ]+ ){0,20}without (?:the )?(?:prior )?written (?:permission|consent)"),
]
#: What follows a name and the word license where no license is meant.
_OTHER = "(?! (?:plates?|numbers?|fees?|holders?|keys?|servers?|renewals?|offices?|exams?|tests?|points)(?= ))"
#: What stands around a name: kind, priority, confidence, pattern with %s for the name.
FORMS = [
    ("identifier", 50, 1.0, "spdx licen[cs]e identifier (?:%s)"),
    ("grant", 40, 0.95, f"(?:{GRANTS}) (?:under|by) (?:the )?(?:terms (?:and conditions )?of )?(?:the |an? )?(?:%s)(?: licen[cs]e)?"),
    ("subject", 35, 0.9, "subject to (?:the )?(?:terms (?:and conditions )?of )?(?:the |an? )?(?:%s)(?: licen[cs]e)?"),
    ("under", 30, 0.9, "under (?:the )?(?:terms (?:and conditions )?of )?(?:the |an? )?(?:%s) licen[cs]e"),
    ("title", 20, 0.8, "(?:%s) (?:licen[cs]e(?: agreement)?|international licen[cs]e)" + _OTHER),
    ("use", 15, 0.7, "(?:licen[cs]e is|licen[cs]e|licensed as|dual licensed as) (?:the )?(?:%s)"),
]


def rules() -> list[dict]:
    """The signature rules in order: sentences of license texts, then every family in every form and names that stand alone where a name is a license by itself."""
    out = [{"label": label, "keyword": words, "kind": "body", "priority": 60, "confidence": 1.0, "regex": regex} for label, words, regex in BODIES]
    for label, keyword, name in FAMILIES:
        for kind, priority, confidence, form in FORMS:
            out.append({"label": label, "keyword": keyword, "kind": kind, "priority": priority, "confidence": confidence, "regex": form % name})
        if "licen" in name or keyword in ("cc", "cc0", "creative", "domain", "rights", "gpl", "lgpl", "agpl", "unlicense"):
            out.append({"label": label, "keyword": keyword, "kind": "mention", "priority": 10, "confidence": 0.6, "regex": name})
    return [r | {"rule": i, "regex": f"(?<= )(?:{r['regex']})(?= )"} for i, r in enumerate(out)]


#: No rule can match a text that has none of these words in it (case ignored) and no match of a gate form. The words are parts
#: of what every name or form needs, and the longest word of what a body holds; the forms need no word so rare.
_NEEDED = ["licens", "licenc", "copyleft", "copyright", "domain", "spdx", "reserved", "cc0", "commons", "gpl", "apache"]
_HELD = {*_NEEDED, *(max(words.split(), key=len) for _, words, _ in BODIES if not any(n in words for n in _NEEDED))}
GATE_WORDS = sorted(w for w in _HELD if not any(v in w for v in _HELD - {w}))
GATE_FORMS = [(["cc"], f"cc{_GAP}by"), (GRANTS.split("|"), f"(?:{GRANTS}){_GAP}(?:under|by)"), (["subject"], f"subject{_GAP}to")]


def gate(text: Column) -> Column:
    """Whether a text can hold a match. Words are looked for in the text in small letters, made once; a form only where one of its words stands."""

    def passes(low: Column) -> Column:
        has = lambda words: reduce(lambda a, b: a | b, [F.contains(low, F.lit(w)) for w in words])
        return reduce(lambda a, b: a | b, [has(GATE_WORDS), *(has(words) & low.rlike(form) for words, form in GATE_FORMS)])

    return F.transform(F.array(F.lower(text)), passes)[0]


_RULE = "array<struct<label:string,keyword:string,kind:string,priority:int,confidence:double,regex:string,rule:int>>"
_FOUND = "array<struct<first:int,last:int,priority:int,rule:int,label:string,kind:string,confidence:double>>"


def _spaces(text: Column) -> Column:
    return F.length(text) - F.length(F.replace(text, F.lit(" "), F.lit("")))


def _places(norm: Column, rule: Column) -> Column:
    """All matches of a rule in ``norm`` (' w0 w1 ... '), as intervals of words."""
    hits = F.regexp_extract_all(norm, rule["regex"], F.lit(0))
    gaps = F.slice(F.split(norm, rule["regex"], -1), F.lit(1), F.size(hits))
    start = F.struct(F.lit(-1).alias("at"), F.array().cast(_FOUND).alias("found"))

    def step(done: Column, pair: Column) -> Column:
        first = done["at"] + _spaces(pair["gap"])
        last = first + _spaces(pair["hit"])
        place = F.struct(*(c.alias(n) for n, c in (("first", first), ("last", last), ("priority", rule["priority"]), ("rule", rule["rule"]), ("label", rule["label"]), ("kind", rule["kind"]), ("confidence", rule["confidence"]))))
        return F.struct(last.alias("at"), F.concat(done["found"], F.array(place).cast(_FOUND)).alias("found"))

    pairs = F.zip_with(gaps, hits, lambda g, h: F.struct(g.alias("gap"), h.alias("hit")))
    return F.aggregate(pairs, start, step, lambda done: done["found"])


def _unsuppressed(found: Column) -> Column:
    """Detections not inside one that outranks them: higher priority, or equal priority and longer or an earlier rule.

    In order of (start, longest first, highest priority, rule) whatever outranks and holds a
    detection comes before it; only those that reach it are still looked at.
    """
    rank = lambda d: F.struct(d["first"].alias("a"), (-d["last"]).alias("b"), (-d["priority"]).alias("c"), d["rule"].alias("d"), d.alias("whole"))
    ordered = F.transform(F.array_sort(F.transform(found, rank)), lambda r: r["whole"])
    start = F.struct(F.array().cast(_FOUND).alias("open"), F.array().cast(_FOUND).alias("kept"))

    def step(done: Column, d: Column) -> Column:
        reach = F.filter(done["open"], lambda o: o["last"] >= d["first"])
        beaten = F.exists(reach, lambda o: (o["last"] >= d["last"]) & (o["priority"] >= d["priority"]))
        kept = F.when(beaten, done["kept"]).otherwise(F.concat(done["kept"], F.array(d).cast(_FOUND)))
        return F.struct(F.when(beaten, reach).otherwise(F.concat(reach, F.array(d).cast(_FOUND))).alias("open"), kept.alias("kept"))

    return F.aggregate(ordered, start, step, lambda done: done["kept"])


def scan(docs: DataFrame) -> DataFrame:
    """Per row of ``docs`` (doc_id, text): n_words, base (places of the BASE phrases) and found (what the rules keep).

    Words are maximal runs of digits, letters a-z after A-Z are lowered, and anything
    beyond ASCII; places are intervals of words, from 0. A text that does not pass the
    gate is not looked at further; a rule runs only where its keyword stands. Suppression
    does not touch base places.

    Null or empty text: no words, nothing found. Repeated rows and null ids stay as
    they are; no rows give no rows; other columns are not read.
    """
    text = F.coalesce("text", F.lit(""))
    lower = F.translate(text, "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz")
    norm = F.when(gate(text), F.concat(F.lit(" "), F.regexp_replace(lower, _SEPARATORS, " "), F.lit(" ")))
    # one space only at either end, also where the text itself begins or ends with separators
    norm = F.regexp_replace(norm, "^ +| +$", " ")
    read = docs.select("doc_id", F.regexp_count(text, F.lit(WORD)).cast("long").alias("n_words"), norm.alias("norm"))
    base_rules = [{"label": label, "keyword": phrase, "kind": "base", "priority": 100, "confidence": 0.9, "regex": f"(?<= ){phrase}(?= )", "rule": -1} for phrase, label in BASE]
    fixed = lambda table: F.from_json(F.lit(json.dumps(table)), _RULE)
    run = lambda table: F.flatten(F.transform(F.filter(fixed(table), lambda r: F.contains(F.col("norm"), r["keyword"])), lambda r: _places(F.col("norm"), r)))
    nothing = F.array().cast(_FOUND)
    return read.select(
        "doc_id",
        "n_words",
        F.coalesce(F.when(F.col("norm").isNotNull(), run(base_rules)), nothing).alias("base"),
        F.coalesce(F.when(F.col("norm").isNotNull(), _unsuppressed(run(rules()))), nothing).alias("found"),
    )
