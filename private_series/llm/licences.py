"""Licence scans: an Aho-Corasick automaton finds tags and notice phrases, a shunting-yard parser evaluates expressions.

Texts are lower-cased (A to Z) and taken as words of ASCII letters and digits and all other
non-ASCII characters.  One pass of the automaton over the words, joined by blanks, finds every place of every phrase: the base phrases,
the notice phrases and the identifier tag ("SPDX-License-Identifier", however its words are joined).
Behind a tag the text itself is read to the end of the line; the expression there (identifiers, and, or, with, parentheses) is parsed to
operators in postfix order and evaluated: "and" asks for all parts (least score), "or" leaves the choice (greatest), "with" lifts a licence
half-way to 1.  Identifiers count whole, with a version where the licence has one, and "+", "-only" or "-or-later" behind it.

Base phrases give their label and places wherever they stand.  For the method's own labels and the score, of phrases inside one another the
longest counts ("cc by nc" is not "cc by"), and a phrase behind one of DENIALS within DENIED_WITHIN words ("not in the public domain") gives none.

The score is how freely a text may be reused: 1 permissive, 0 all rights reserved; without any sign
NEUTRAL.  It is the least over expressions and phrases found.

Edge cases: null and empty texts have no words, no places and the neutral score; an expression that doesn't parse gives the label
"unparsed" and the neutral score; an unknown identifier gives its own name as label and the neutral score; repeated rows are equal; very long
texts are taken whole; extra columns pass through, but for one named as the result, which is replaced; an empty table gives no rows.
"""

from __future__ import annotations

import re
from collections import Counter
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

NEUTRAL, DENIED_WITHIN = 0.5, 3
DENIALS = frozenset(("not", "no", "never", "non", "without"))
#: Base phrases and their labels.
BASE = {"cc by": "cc-by", "general public license": "gpl", "all rights reserved": "reserved"}
#: Label, score, identifiers (a pattern for the whole of one), names that stand before "license" or "licence".
LICENCES = (
    ("mit", 1.0, r"mit(-0)?", ("mit", "expat")),
    ("apache", 0.95, r"apache-\d\.\d", ("apache", "apache software")),
    ("bsd", 1.0, r"0bsd|bsd-[1-4]-clause(-[a-z0-9-]+)?", ("bsd", "2 clause bsd", "3 clause bsd", "bsd 2 clause", "bsd 3 clause")),
    ("isc", 1.0, r"isc", ("isc",)),
    ("zlib", 1.0, r"zlib", ("zlib",)),
    ("boost", 1.0, r"bsl-1\.0", ("boost software",)),
    ("public-domain", 1.0, r"cc0-1\.0|unlicense|pddl-1\.0", ("public domain dedication and",)),
    ("ofl", 0.9, r"ofl-\d\.\d", ("open font", "sil open font")),
    ("artistic", 0.8, r"artistic-\d\.\d(-[a-z0-9]+)?", ("artistic",)),
    ("mpl", 0.7, r"mpl-\d\.\d(-no-copyleft-exception)?", ("mozilla public",)),
    ("epl", 0.6, r"epl-\d\.\d", ("eclipse public",)),
    ("cddl", 0.6, r"cddl-\d\.\d", ("common development and distribution",)),
    ("eupl", 0.5, r"eupl-\d\.\d", ("european union public",)),
    ("lgpl", 0.6, r"lgpl-\d\.\d", ("lesser general public", "library general public", "gnu lesser general public", "gnu library general public")),
    ("gpl", 0.4, r"gpl-\d\.\d", ("general public", "gnu general public")),
    ("agpl", 0.3, r"agpl-\d\.\d", ("affero general public", "gnu affero general public")),
    ("reserved", 0.0, r"proprietary|licenseref-proprietary", ("proprietary",)),
)
#: Terms of the attribution family by the short form of what is added to "by".
ATTRIBUTION = {"": ("cc-by", 0.9), "sa": ("cc-by-sa", 0.7), "nd": ("cc-by-nd", 0.5), "nc": ("cc-by-nc", 0.3), "nc sa": ("cc-by-nc-sa", 0.3), "nc nd": ("cc-by-nc-nd", 0.2)}
LONG_FORMS = {"sa": ("sharealike", "share alike"), "nd": ("noderivatives", "noderivs", "no derivatives"), "nc": ("noncommercial", "non commercial")}
#: Notice phrases that no rule makes: label and score.
SENTENCES = {
    "permission is hereby granted free of charge": ("mit", 1.0),
    "redistribution and use in source and binary forms": ("bsd", 1.0),
    "creative commons": ("cc", 0.7),
    "public domain": ("public-domain", 1.0),
    "licensed under": ("licensed", 0.6),
    "all rights reserved": ("reserved", 0.0),
}
TAG = "spdx license identifier"
TOKEN = re.compile(rb"[()]|[a-z0-9.+\-]+")
BINDS = {b"or": 1, b"and": 2, b"with": 3}
_WORD_BYTES = bytes(x if chr(x) in "0123456789abcdefghijklmnopqrstuvwxyz" or x > 127 else x + 32 if chr(x) in "ABCDEFGHIJKLMNOPQRSTUVWXYZ" else 32 for x in range(256))
_WORD = re.compile(rb"[0-9a-z\x80-\xff]+")


def notices() -> dict[str, tuple[str, float]]:
    """Notice phrases by rule: label and score."""
    out = dict(SENTENCES)
    for label, score, _, names in LICENCES:
        out |= {f"{name} {word}": (label, score) for name in names for word in ("license", "licence")}
    for terms, found in ATTRIBUTION.items():
        out[f"cc by {terms}".strip()] = found
        forms = [""]
        for term in terms.split():
            forms = [f"{a} {b}" for a in forms for b in LONG_FORMS[term]]
        out |= {f"creative commons attribution{form}": found for form in forms}
    return out


NOTICES = notices()
_IDENTIFIERS = [(re.compile(pattern), label, score) for label, score, pattern, _ in LICENCES]
_IDENTIFIERS += [(re.compile("-".join(["cc-by", *terms.split(), r"\d\.\d"])), label, score) for terms, (label, score) in ATTRIBUTION.items()]


def licence_of(identifier: str) -> tuple[str, float]:
    """Label and score of an identifier taken whole; of one unknown, its own name and the neutral score."""
    base = identifier.removesuffix("+").removesuffix("-only").removesuffix("-or-later")
    for pattern, label, score in _IDENTIFIERS:
        if pattern.fullmatch(base):
            return label, score
    return identifier, NEUTRAL


def to_postfix(tokens: list[bytes]) -> list[bytes] | None:
    """Shunting-yard: infix to postfix; None if the expression isn't well formed."""
    out, waiting, operand = [], [], True
    for t in tokens:
        if t in BINDS:
            if operand:
                return None
            while waiting and waiting[-1] != b"(" and BINDS[waiting[-1]] >= BINDS[t]:
                out.append(waiting.pop())
            waiting.append(t)
            operand = True
        elif t == b"(":
            if not operand:
                return None
            waiting.append(t)
        elif t == b")":
            if operand:
                return None
            while waiting and waiting[-1] != b"(":
                out.append(waiting.pop())
            if not waiting:
                return None
            waiting.pop()
        else:
            if not operand:
                return None
            out.append(t)
            operand = False
    if operand or b"(" in waiting:
        return None
    return out + waiting[::-1]


def evaluate(expression: bytes) -> tuple[set[str], float]:
    """Labels of a licence expression and its score."""
    tokens = TOKEN.findall(expression.lower())
    postfix = to_postfix(tokens) if tokens else None
    if postfix is None:
        return {"unparsed"}, NEUTRAL
    labels, stack = Counter(), []
    for t in postfix:
        if t == b"with":
            labels[stack.pop()[1]] -= 1  # the exception is no licence
            score, label = stack.pop()
            stack.append(((1.0 + score) / 2, label))
        elif t in BINDS:
            a, b = stack.pop(), stack.pop()
            stack.append(min(a, b) if t == b"and" else max(a, b))
        else:
            label, score = licence_of(t.decode())
            stack.append((score, label))
            labels[label] += 1
    return {k for k, n in labels.items() if n > 0}, stack[0][0]


def automaton():
    import ahocorasick

    found = ahocorasick.Automaton()
    for phrase in {TAG, *BASE, *NOTICES}:
        found.add_word(f" {phrase} ", phrase)
    found.make_automaton()
    return found


def tagged(lower: bytes, at: int) -> bytes:
    """The expression behind a tag that ends at ``at``: to the end of the line, or where no token of an expression follows."""
    end = lower.find(b"\n", at)
    part, depth, operand = [], 0, True
    for m in TOKEN.finditer(lower, at, end if end >= 0 else len(lower)):
        t = m[0]
        if not operand and t not in BINDS and t != b")" or t == b")" and not depth:
            break
        depth += (t == b"(") - (t == b")")
        operand = t in BINDS or t == b"("
        part.append(t)
    return b" ".join(part)


def scan(text: bytes | None, found) -> tuple[int, int, int | None, int | None, str, str, float]:
    """n_words, n_base, first_word, last_word, base_labels, labels, score."""
    text = text or b""
    words = text.translate(_WORD_BYTES).split()
    joined = b" " + b" ".join(words) + b" " if words else b""
    marks, at, number = [], 0, 0
    for start, phrase in sorted((end - len(p) - 1, p) for end, p in found.iter(joined.decode("latin-1"))):
        number += joined.count(b" ", at, start)
        at = start
        marks.append((number, number + phrase.count(" ") + 1, phrase))
    places = [a for a, _, p in marks if p in BASE]
    base, labels, scores, reach = {BASE[p] for _, _, p in marks if p in BASE}, set(), [], -1
    for first, last, phrase in sorted(marks, key=lambda m: (m[0], -m[1])):
        if last <= reach:  # inside a longer one
            continue
        reach = last
        if phrase == TAG:
            lower = text.lower()
            ends = [m.end() for m in _WORD.finditer(lower)]
            more, value = evaluate(tagged(lower, ends[last - 1]))
        elif DENIALS.isdisjoint(w.decode("latin-1") for w in words[max(0, first - DENIED_WITHIN) : first]):
            label, value = NOTICES[phrase]
            more = {label}
        else:
            continue
        labels |= more
        scores.append(value)
    return len(words), len(places), min(places, default=None), max(places, default=None), ",".join(sorted(base)), ",".join(sorted(labels | base)), min(scores, default=NEUTRAL)


COLUMNS = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double"


def scan_licences(docs: DataFrame, text: str = "text", name: str = "licence") -> DataFrame:
    """docs with what a scan of each text finds (struct of COLUMNS)."""

    @F.pandas_udf(COLUMNS)
    def find(parts: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
        machine = automaton()
        for texts in parts:
            rows = pd.DataFrame([scan(t.encode(), machine) for t in texts], columns=[c.split()[0] for c in COLUMNS.split(", ")])
            yield rows.astype({"first_word": "Int64", "last_word": "Int64"})

    return docs.withColumn(name, find(F.coalesce(F.col(text), F.lit(""))))
