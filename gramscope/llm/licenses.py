"""Licence scans: one Aho-Corasick pass for identifier tags and notice phrases, then expressions.

The automaton holds the notice phrases, the usual spellings of the names of all listed licences and the tag
``spdx-license-identifier:``. Of hits that lie in one another the longest counts. ``all rights reserved`` is a restricted
finding, unless a notice or tag stands within ``NEAR`` characters, which then says what is granted. After a tag the rest of the line is
an expression of AND, OR, WITH and brackets, which a shunting-yard parser brings into reverse Polish order; WITH binds
tighter than AND, AND tighter than OR, as SPDX has it. The expression is permissive if some choice of its OR branches is.
A document is ``permissive`` if all its findings are, ``restricted`` if one isn't, ``none`` without findings.

Defined results: null and empty texts have no findings. Expressions that don't parse are findings with the class
``invalid``, which is restricted. Findings are distinct and sorted. Each row gets its own result row, also repeated
ones; a null doc_id stays null. Extra columns are ignored. Matching ignores case and treats any white space as one blank.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from .common import id_and_text, read

TAG = "spdx-license-identifier:"
PERMISSIVE = frozenset("mit apache-2.0 bsd-2-clause bsd-3-clause isc zlib unlicense 0bsd cc0-1.0 cc-by-4.0 bsl-1.0 python-2.0 artistic-2.0 postgresql".split())
COPYLEFT = frozenset("gpl-2.0 gpl-2.0-only gpl-2.0-or-later gpl-3.0 gpl-3.0-only gpl-3.0-or-later lgpl-2.1 lgpl-2.1-only lgpl-2.1-or-later lgpl-3.0 lgpl-3.0-only lgpl-3.0-or-later agpl-3.0 agpl-3.0-only agpl-3.0-or-later mpl-2.0 epl-2.0 cc-by-sa-4.0 cc-by-nc-4.0 cc-by-nc-sa-4.0 cc-by-nd-4.0".split())
#: Exceptions that lift the restriction for those who only link.
LINKING = frozenset("classpath-exception-2.0 gcc-exception-3.1 autoconf-exception-3.0 linux-syscall-note".split())
PHRASES = {
    "released under the mit license": "mit",
    "permission is hereby granted, free of charge, to any person obtaining a copy": "mit",
    "licensed under the mit license": "mit",
    "licensed under the apache license, version 2.0": "apache-2.0",
    "gnu general public license, version 3": "gpl-3.0",
    "gnu general public license, version 2": "gpl-2.0",
    "gnu lesser general public license": "lgpl-3.0",
    "gnu affero general public license": "agpl-3.0",
    "mozilla public license, version 2.0": "mpl-2.0",
    "licensed under cc by-nc 4.0": "cc-by-nc-4.0",
    "licensed under cc by-sa 4.0": "cc-by-sa-4.0",
    "licensed under cc by 4.0": "cc-by-4.0",
    "redistribution and use in source and binary forms, with or without modification": "bsd-3-clause",
    "this is free and unencumbered software released into the public domain": "unlicense",
}
RESERVED, RESERVED_ID, NEAR = "all rights reserved", "all-rights-reserved", 300
#: Names of licences that come in versions, with the versions and the identifier without one, which stands for notices that give none.
VERSIONED = {
    "gpl": (["gnu general public license", "gnu gpl", "gpl"], ["2.0", "3.0"]),
    "lgpl": (["gnu lesser general public license", "gnu library general public license", "gnu lgpl", "lgpl"], ["2.1", "3.0"]),
    "agpl": (["gnu affero general public license", "gnu agpl", "agpl"], ["3.0"]),
    "mpl": (["mozilla public license", "mpl"], ["2.0"]),
    "epl": (["eclipse public license", "epl"], ["2.0"]),
    "apache": (["apache license", "apache software license"], ["2.0"]),
    "bsl": (["boost software license"], ["1.0"]),
    "python": (["python software foundation license", "psf license", "python license"], ["2.0"]),
    "artistic": (["artistic license"], ["2.0"]),
    "cc-by": (["creative commons attribution", "cc by", "cc-by"], ["4.0"]),
    "cc-by-sa": (["creative commons attribution-sharealike", "creative commons attribution-share alike", "cc by-sa", "cc-by-sa"], ["4.0"]),
    "cc-by-nc": (["creative commons attribution-noncommercial", "creative commons attribution-non-commercial", "cc by-nc", "cc-by-nc"], ["4.0"]),
    "cc-by-nc-sa": (["creative commons attribution-noncommercial-sharealike", "cc by-nc-sa", "cc-by-nc-sa"], ["4.0"]),
    "cc-by-nd": (["creative commons attribution-noderivatives", "creative commons attribution-noderivs", "cc by-nd", "cc-by-nd"], ["4.0"]),
    "cc0": (["creative commons zero", "cc0"], ["1.0"]),
}
#: Names that are common words elsewhere: notices only with "license" or after "under".
NAMED = {
    "mit": ["mit", "expat"],
    "isc": ["isc"],
    "zlib": ["zlib", "zlib/libpng"],
    "postgresql": ["postgresql"],
    "unlicense": ["unlicense"],
    "0bsd": ["0bsd", "bsd zero clause", "zero-clause bsd"],
    "bsd-2-clause": ["bsd 2-clause", "2-clause bsd", "simplified bsd", "freebsd"],
    "bsd-3-clause": ["bsd 3-clause", "3-clause bsd", "new bsd", "modified bsd"],
    "gpl": ["gpl"],
    "lgpl": ["lgpl"],
    "agpl": ["agpl"],
}
#: Sentences of licence texts.
SENTENCES = {
    "and/or distribute this software for any purpose with or without fee is hereby granted, provided that": "isc",
    "and distribute this software for any purpose with or without fee is hereby granted, provided that": "isc",
    "and/or distribute this software for any purpose with or without fee is hereby granted.": "0bsd",
    "this software is provided 'as-is', without any express or implied warranty. in no event will the authors be held liable": "zlib",
    "permission is hereby granted, free of charge, to any person or organization obtaining a copy": "bsl-1.0",
    "and distribute this software and its documentation for any purpose, without fee, and without a written agreement is hereby granted": "postgresql",
    "https://unlicense.org": "unlicense",
    "http://unlicense.org": "unlicense",
    "creativecommons.org/publicdomain/zero/1.0": "cc0-1.0",
} | {f"creativecommons.org/licenses/{x}/4.0": f"cc-{x}-4.0" for x in ("by", "by-sa", "by-nc", "by-nc-sa", "by-nd")}
LATER = ("+", " or later", " or any later version", ", or any later version", " or (at your option) any later version", ", or (at your option) any later version")
SCHEMA = "doc_id long, licenses array<string>, verdict string, n_tags int"
LINE_END = re.compile("[\n\r\v\f\x1c-\x1e\x85\u2028\u2029]")
BINDING = {"or": 1, "and": 2, "with": 3}
WORD = re.compile(r"\(|\)|[a-z0-9.+\-]+")


def polish(expression: str) -> list[str] | None:
    """Reverse Polish order of an expression in lower case; None if it is malformed."""
    out, ops, operand = [], [], True
    words = WORD.findall(expression)
    if not words or re.sub(r"\s+", "", expression) != "".join(words):
        return None
    for w in words:
        if w == "(":
            if not operand:
                return None
            ops.append(w)
        elif w == ")":
            if operand:
                return None
            while ops and ops[-1] != "(":
                out.append(ops.pop())
            if not ops:
                return None
            ops.pop()
        elif w in BINDING:
            if operand:
                return None
            while ops and ops[-1] != "(" and BINDING[ops[-1]] >= BINDING[w]:
                out.append(ops.pop())
            ops.append(w)
            operand = True
        else:
            if not operand:
                return None
            out.append(w)
            operand = False
    if operand or "(" in ops:
        return None
    return out + ops[::-1]


def permissive(license_id: str) -> bool:
    return license_id.rstrip("+") in PERMISSIVE


def evaluate(rpn: list[str]) -> bool | None:
    """Whether an expression can be met by permissive terms alone; None if WITH lacks simple operands."""
    stack: list[tuple[bool, str | None]] = []
    for w in rpn:
        if w not in BINDING:
            stack.append((permissive(w), w))
            continue
        (b, y), (a, x) = stack.pop(), stack.pop()
        if w == "with":
            if x is None or y is None:
                return None
            stack.append((a or y in LINKING, None))
        else:
            stack.append((a or b if w == "or" else a and b, None))
    return stack[0][0]


def notices() -> dict[str, str]:
    """Usual notices in lower case and their licences; they count as whole words."""
    out = dict(SENTENCES)
    ids = PERMISSIVE | COPYLEFT
    for family, (names, versions) in VERSIONED.items():
        for name in names:
            if "license" in name or "creative" in name:
                out[name] = family
            for version in versions:
                base = f"{family}-{version}"
                for v in {version, version.removesuffix(".0")}:
                    fsf = [f" as published by the free software foundation{a}version {v}{b}" for a in ("; ", ", ", "; either ", ", either ") for b in ("", " of the license")]
                    for spelt in [f"{name}{a}{v}" for a in (" ", ", ", " v", ", v", " v.", " version ", ", version ", "v", "-", " (version ", " - version ")] + [name + x for x in fsf if f"{base}-or-later" in ids]:
                        out[spelt] = base
                        if f"{base}-or-later" in ids:
                            out |= {spelt + x: f"{base}-or-later" for x in LATER} | {f"{spelt} only": f"{base}-only"}
    for name, spellings in NAMED.items():
        for x in spellings:
            out |= dict.fromkeys([f"{x} license", f"{x} licensed", f"{x}-licensed", f"license: {x}", f"licensed under {x}", f"licensed under the {x}", f"released under {x}", f"released under the {x}", f"distributed under the {x}", f"available under the {x}"], name)
    out |= {"the unlicense": "unlicense", "0bsd": "0bsd"} | {x: x for x in ids if "-" in x}
    return out | {k.replace("license", "licence"): v for k, v in out.items() if "license" in k and "/" not in k}


def automaton() -> ahocorasick.Automaton:
    """Values are (length, licence, whether it must be whole words)."""
    found = ahocorasick.Automaton()
    for phrase, name in notices().items():
        found.add_word(phrase, (len(phrase), name, True))
    for phrase, name in PHRASES.items():
        found.add_word(phrase, (len(phrase), name, False))
    found.add_word(RESERVED, (len(RESERVED), RESERVED_ID, True))
    found.add_word(TAG, (len(TAG), "", False))
    found.make_automaton()
    return found


def _whole(flat: str, start: int, end: int) -> bool:
    """Whether words begin and end there; a version goes on after a point."""
    if start and flat[start].isalnum() and (flat[start - 1].isalnum() or flat[start - 1] in "-_"):
        return False
    after = flat[end : end + 2]
    return not (flat[end - 1].isalnum() and (after[:1].isalnum() or after[:1] in ("-", "_", ".") and after[1:].isalnum()))


def hits(flat: str, found: ahocorasick.Automaton) -> list[str]:
    """Licences of the notices in a text in lower case with single blanks."""
    spans = []
    for last, (length, name, whole) in found.iter(flat):
        start, end = last + 1 - length, last + 1
        if not whole or _whole(flat, start, end):
            spans.append((start, -end, name))
    out, reserved, granted, reach = [], [], [], -1
    for start, end, name in sorted(spans):
        if -end <= reach:
            continue
        reach = -end
        if name == RESERVED_ID:
            reserved.append((start, reach))
            continue
        granted.append((start, reach))
        if name:
            out.append(name)
    if any(all(s > end + NEAR or e < start - NEAR for s, e in granted) for start, end in reserved):
        out.append(RESERVED_ID)
    return out


def scan(text: str | None, found: ahocorasick.Automaton) -> tuple[list[str], str, int]:
    """(findings, verdict, number of tags) of a text."""
    if not text:
        return [], "none", 0
    lines = text.lower()
    names, ok = set(), True
    tags = [(last + 1 - length, last + 1) for last, (length, name, _) in found.iter(lines) if not name]
    if tags:
        rest_of, at = [], 0
        for (start, end), (following, _) in zip(tags, [*tags[1:], (len(lines), 0)]):
            line = LINE_END.search(lines, end)
            upto = min(following, line.start() if line else len(lines))
            expression = re.sub(r"\*/|-->|\s+$", "", lines[end:upto]).strip()
            rpn = polish(expression)
            verdict = None if rpn is None else evaluate(rpn)
            if verdict is None:
                names.add("invalid")
                ok = False
            else:
                names.add(" ".join(expression.split()))
                ok = ok and verdict
            # identifiers in an expression, also a malformed one, are no notices besides
            rest_of += [lines[at:end], " ".join(w for w in lines[end:upto].split() if w.strip("()") not in PERMISSIVE | COPYLEFT) if verdict is None else ""]
            at = upto
        lines = " ".join([*rest_of, lines[at:]])
    noticed = hits(" ".join(lines.split()), found)
    names.update(noticed)
    ok = ok and all(map(permissive, noticed))
    return sorted(names), "none" if not names else "permissive" if ok else "restricted", len(tags)


def _kernel(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
    found = automaton()
    for batch in batches:
        got = [scan(t, found) for t in batch.column(1).to_pylist()]
        yield pa.RecordBatch.from_arrays(
            [batch.column(0), pa.array([g[0] for g in got], pa.list_(pa.string())), pa.array([g[1] for g in got], pa.string()), pa.array([g[2] for g in got], pa.int32())],
            ["doc_id", "licenses", "verdict", "n_tags"],
        )


def licenses(docs: DataFrame) -> DataFrame:
    """(doc_id, licenses, verdict, n_tags) of every document."""
    return id_and_text(docs).mapInArrow(_kernel, SCHEMA)


def op8_license_scan(spark, sf_dir: str) -> DataFrame:
    return licenses(read(spark, sf_dir, "documents"))


#: Families of notices as regular expressions, written apart from the tables above; further licences and tags are left to the tests.
_FAMILIES = {
    "mit": "(under|the) (the )?mit licen[cs]e|hereby granted, free of charge, to any person obtaining a copy of this",
    "apache-2.0": "apache licen[cs]e,? v?(ersion )?2(\\.0)?",
    "gpl-3.0": "gnu general public licen[cs]e,? v?(ersion )?3(\\.0)?",
    "gpl-2.0": "gnu general public licen[cs]e,? v?(ersion )?2(\\.0)?",
    "mpl-2.0": "mozilla public licen[cs]e,? v?(ersion )?2(\\.0)?",
    "bsd-3-clause": "redistribution and use in source and binary forms, with or without modification",
    "cc-by-nc-4.0": "(cc|creative commons) by-nc 4\\.0",
    "cc-by-sa-4.0": "(cc|creative commons) by-sa 4\\.0",
    "cc-by-4.0": "(cc|creative commons) by 4\\.0",
}


def _sql() -> str:
    any_ = "|".join(_FAMILIES.values())
    hits = ", ".join(f"CASE WHEN regexp_matches(f, '{x}') THEN '{n}' END" for n, x in _FAMILIES.items())
    near = f"({any_}).{{{{0,{NEAR}}}}}all rights reserved|all rights reserved.{{{{0,{NEAR}}}}}({any_})".replace("{{", "{").replace("}}", "}")
    return f"""
    WITH f AS (SELECT doc_id, trim(regexp_replace(lower(text), '\\s+', ' ', 'g')) AS f FROM documents),
    n AS (SELECT doc_id, list_sort(list_distinct(list_filter([{hits}, CASE WHEN contains(f, 'all rights reserved') AND NOT regexp_matches(f, '{near}') THEN 'all-rights-reserved' END], lambda x: x IS NOT NULL))) AS licenses FROM f)
    SELECT doc_id, licenses, CASE WHEN len(licenses) = 0 THEN 'none' WHEN len(list_filter(licenses, lambda x: x NOT IN ('mit', 'apache-2.0', 'bsd-3-clause', 'cc-by-4.0'))) = 0 THEN 'permissive' ELSE 'restricted' END AS verdict, 0::INTEGER AS n_tags FROM n
    """


SQL = _sql()
