"""License scan: one Aho-Corasick pass finds notice phrases and identifier tags, a shunting-yard
parser reads and evaluates the expressions behind the tags.

After a tag the longest expression from its start counts whose operands are identifiers that are known here or
LicenseRef- names, and whose exceptions are named as such; what follows it is prose, and a tag without one gives nothing. Nulls and
empty texts have no words and no labels. A text is scanned whole, whatever its length; equal
texts give equal rows, and columns other than doc_id and text are not read.
"""

from __future__ import annotations

import re

import ahocorasick
import pyarrow as pa
from pyspark.sql import DataFrame

from starweave.llm.text import id_and_text, texts_of
from starweave.plans.scratch import ship

# The phrases that a contract names, and the labels they give.
BASE_PHRASES = {
    "under the mit license": "mit",
    "apache license version 2": "apache-2",
    "cc by nc": "cc-by-nc",
}
# Further notices known to this scanner: phrase, label, how strongly it is a grant rather than a mention.
NOTICES = {
    "licensed under the apache license": ("apache-2", 0.8),
    "permission is hereby granted free of charge to any person obtaining a copy": ("mit", 0.9),
    "mit license": ("mit", 0.5),
    "gnu general public license version 2": ("gpl-2.0", 0.7),
    "gnu general public license version 3": ("gpl-3.0", 0.7),
    "gnu general public license": ("gpl", 0.5),
    "gnu lesser general public license": ("lgpl", 0.6),
    "gnu affero general public license": ("agpl", 0.6),
    "mozilla public license": ("mpl", 0.6),
    "eclipse public license": ("epl", 0.6),
    "redistribution and use in source and binary forms": ("bsd", 0.8),
    "bsd 2 clause": ("bsd-2-clause", 0.6),
    "bsd 3 clause": ("bsd-3-clause", 0.6),
    "isc license": ("isc", 0.5),
    "cc by sa": ("cc-by-sa", 0.6),
    "cc by nd": ("cc-by-nd", 0.6),
    "cc by 4 0": ("cc-by", 0.6),
    "creative commons attribution": ("cc-by", 0.5),
    "cc0 1 0": ("cc0", 0.6),
    "all rights reserved": ("all-rights-reserved", 0.4),
}
# Identifiers that may stand in an expression, in lower case; a plus after one is allowed.
IDENTIFIERS = frozenset((
    "0bsd afl-3.0 agpl-3.0 agpl-3.0-only agpl-3.0-or-later apache-1.1 apache-2.0 artistic-1.0 artistic-2.0 blueoak-1.0.0 bsd-2-clause bsd-2-clause-patent bsd-3-clause bsd-3-clause-clear "
    "bsd-4-clause bsl-1.0 busl-1.1 cc-by-3.0 cc-by-4.0 cc-by-nc-3.0 cc-by-nc-4.0 cc-by-nc-nd-4.0 cc-by-nc-sa-4.0 cc-by-nd-4.0 cc-by-sa-3.0 cc-by-sa-4.0 cc0-1.0 cddl-1.0 cecill-2.1 cpl-1.0 ecl-2.0 "
    "epl-1.0 epl-2.0 eupl-1.1 eupl-1.2 gfdl-1.3 gpl-1.0 gpl-2.0 gpl-2.0-only gpl-2.0-or-later gpl-3.0 gpl-3.0-only gpl-3.0-or-later isc lgpl-2.0 lgpl-2.1 lgpl-2.1-only lgpl-2.1-or-later "
    "lgpl-3.0 lgpl-3.0-only lgpl-3.0-or-later mit mit-0 mpl-1.1 mpl-2.0 ms-pl ncsa odbl-1.0 ofl-1.1 openssl postgresql python-2.0 ruby sspl-1.0 unicode-dfs-2016 unlicense vim w3c wtfpl x11 zlib zpl-2.1").split())
TAGS = ("spdx license identifier", "license expression")
# Identifiers whose label differs from the identifier in lower case.
ALIASES = {"apache-2.0": "apache-2", "cc-by-nc-4.0": "cc-by-nc", "cc-by-nc-3.0": "cc-by-nc", "cc-by-4.0": "cc-by", "cc-by-sa-4.0": "cc-by-sa",
           "cc0-1.0": "cc0", "gpl-3.0-only": "gpl-3.0", "gpl-3.0-or-later": "gpl-3.0", "gpl-2.0-only": "gpl-2.0", "gpl-2.0-or-later": "gpl-2.0"}
PERMISSIVE = frozenset({"mit", "apache-2", "bsd", "bsd-2-clause", "bsd-3-clause", "isc", "cc0", "cc-by", "zlib", "unlicense"})

_KEEP = [c for c in range(256) if 48 <= c <= 57 or 97 <= c <= 122 or c >= 128]
_TO_WORDS = bytes(c if c in _KEEP else c + 32 if 65 <= c <= 90 else 32 for c in range(256))
_TAG_IN_RAW = re.compile(r"(?:spdx-license-identifier|license-expression)[ \t]*:[ \t]*([^\n\r]*)", re.I)
_TOKEN = re.compile(r"[()]|[A-Za-z0-9][A-Za-z0-9.+\-:]*")
_RANK = {"OR": 1, "AND": 2, "WITH": 3}

SCHEMA = ("doc_id long, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, "
          "expressions string, permissive boolean")


def normalize(text: str) -> str:
    """Lower-case words between single spaces, with one at either end. Works on UTF-8 bytes held as Latin-1."""
    return f" {b' '.join(text.encode('utf-8', 'surrogatepass').translate(_TO_WORDS).split()).decode('latin-1')} "


def automaton() -> ahocorasick.Automaton:
    found = ahocorasick.Automaton()
    for phrase in {*BASE_PHRASES, *NOTICES, *TAGS}:
        found.add_word(f" {phrase} ", phrase)
    found.make_automaton()
    return found


def parse_expression(text: str):
    """Shunting-yard: a nested (operator, left, right) tuple with identifiers as leaves; None if malformed.

    ``with`` binds tightest, then ``and``, then ``or``; equal operators group to the left.
    """
    out: list = []
    ops: list[str] = []

    def reduce() -> bool:
        op = ops.pop()
        if len(out) < 2:
            return False
        right, left = out.pop(), out.pop()
        out.append((op, left, right))
        return True

    operand_next = True
    for token in _TOKEN.findall(text):
        word = token.upper()
        if token == "(" and operand_next:
            ops.append("(")
        elif token == ")" and not operand_next:
            while ops and ops[-1] != "(":
                if not reduce():
                    return None
            if not ops:
                return None
            ops.pop()
        elif word in _RANK and not operand_next:
            while ops and ops[-1] != "(" and _RANK[ops[-1]] >= _RANK[word]:
                if not reduce():
                    return None
            ops.append(word)
            operand_next = True
        elif token not in "()" and word not in _RANK and operand_next:
            out.append(token.lower())
            operand_next = False
        elif not operand_next and token not in "()" and word not in _RANK and not any(o == "(" for o in ops):
            break  # prose after the expression
        else:
            return None
    while ops:
        if ops[-1] == "(" or not reduce():
            return None
    return out[0] if len(out) == 1 and not operand_next else None


def known(token: str, exception: bool) -> bool:
    word = token.lower()
    return "exception" in word if exception else word.rstrip("+") in IDENTIFIERS or word.startswith("licenseref-") and len(word) > 11


def leading_expression(text: str):
    """The longest expression of known names that ``text`` begins with, parsed; None if there is none. One pass: wherever an
    operand or a closing bracket leaves no bracket open, an expression may end."""
    depth, ends, operand_next, exception = 0, 0, True, False
    found = list(_TOKEN.finditer(text))
    for i, m in enumerate(found):
        token, word = m[0], m[0].upper()
        if operand_next:
            if token == "(" and not exception:
                depth += 1
                continue
            if token in "()" or word in _RANK or not known(token, exception):
                break
            operand_next = exception = False
        elif token == ")" and depth:
            depth -= 1
        elif word in _RANK:
            operand_next, exception = True, word == "WITH"
            continue
        else:
            break
        if not depth:
            ends = i + 1
    return parse_expression(text[: found[ends - 1].end()]) if ends else None


def identifiers(tree) -> set[str]:
    """License labels in an expression; what follows ``with`` is an exception, not a license."""
    if isinstance(tree, str):
        return {ALIASES.get(tree.rstrip("+"), tree.rstrip("+"))}
    op, left, right = tree
    return identifiers(left) if op == "WITH" else identifiers(left) | identifiers(right)


def allows(tree, allowed: frozenset[str]) -> bool:
    """Can the expression be met with licenses of ``allowed`` alone?"""
    if isinstance(tree, str):
        return identifiers(tree) <= allowed
    op, left, right = tree
    if op == "WITH":
        return allows(left, allowed)
    return (any if op == "OR" else all)((allows(left, allowed), allows(right, allowed)))


def show(tree) -> str:
    if isinstance(tree, str):
        return tree
    return f"({show(tree[1])} {tree[0].lower()} {show(tree[2])})"


def scan(text: str, machine: ahocorasick.Automaton) -> tuple:
    """One text's row of SCHEMA without its id."""
    norm = normalize(text)
    n_words = norm.count(" ") - 1 if len(norm) > 2 else 0
    places: list[tuple[int, str]] = []
    tagged = False
    at, words = 0, 0
    hits = sorted((end - len(phrase) - 1, phrase) for end, phrase in machine.iter(norm)) if n_words else []
    for start, phrase in hits:
        words += norm.count(" ", at, start)
        at = start
        places.append((words, phrase))
        tagged |= phrase in TAGS
    base = [(w, BASE_PHRASES[p]) for w, p in places if p in BASE_PHRASES]
    weights = {label: 0.6 for _, label in base}
    for _, p in places:
        if p in NOTICES:
            label, weight = NOTICES[p]
            weights[label] = max(weight, weights.get(label, 0.0))
    trees = [t for m in (_TAG_IN_RAW.findall(text) if tagged else ()) if (t := leading_expression(m)) is not None]
    for tree in trees:
        for label in identifiers(tree):
            weights[label] = max(0.95, weights.get(label, 0.0))
    rest = 1.0
    for label in sorted(weights):
        rest *= 1.0 - weights[label]
    return (n_words, len(base), min((w for w, _ in base), default=None), max((w for w, _ in base), default=None), ",".join(sorted({x for _, x in base})),
            ",".join(sorted(weights)), 1.0 - rest, "; ".join(map(show, trees)) or None, all(allows(t, PERMISSIVE) for t in trees) if trees else None)


def license_scan(docs: DataFrame) -> DataFrame:
    """One row per document: word count, base places and labels, all labels, a 0-1 score, tag expressions.

    No shuffle: a narrow map over the scan, bounded by one Arrow batch.
    """
    ship(docs.sparkSession)

    def rows(batches):
        machine = automaton()
        for batch in batches:
            found = [scan(t, machine) for t in texts_of(batch.column(1))]
            cols = list(zip(*found)) or [()] * 9
            kinds = [pa.int64()] * 4 + [pa.string()] * 2 + [pa.float64(), pa.string(), pa.bool_()]
            yield pa.RecordBatch.from_arrays([batch.column(0), *[pa.array(c, k) for c, k in zip(cols, kinds)]], names=[x.split()[0] for x in SCHEMA.split(", ")])

    return id_and_text(docs).mapInArrow(rows, SCHEMA)
