"""License scans: Aho-Corasick over words for tags and notices, shunting-yard for licence expressions.

Words are runs of digits, letters and non-ASCII characters after A-Z is lower-cased. One automaton holds
all phrases, each as its words between single spaces, so one pass over a text finds every place. A tag
(``spdx license identifier``) is followed in the raw text by an expression of identifiers, ``and``, ``or``,
``with`` and brackets, up to the next tag or the line's end; it is brought to postfix form and evaluated: which
licences it names, and whether a set of accepted licences satisfies it. Both take one step a piece, so an
expression may have any number of alternatives.

``labels`` holds what phrases and expressions name; ``score`` is 1 for a text with a valid tag, 0.9 for a
notice phrase, 0.5 for a weaker mention, else 0; ``accepted`` tells whether accepted licences satisfy every
expression of the text, null without any. The time for a text is in proportion to its length.

Defined cases: null is an empty text: no words, no places, null first and last word, empty labels, score 0;
a broken expression names nothing but counts as a weak mention; rows are independent, so repeated rows give
repeated results; other columns are ignored; an empty table gives an empty result.
"""

from __future__ import annotations

import re
from functools import lru_cache

import pyarrow as pa
from pyspark.sql import DataFrame

from .common import ship_code
from .grouped import slices

#: Phrases that are counted as places, and their labels.
BASE_PHRASES = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Notice phrases of well-known licences, beyond the base ones.
NOTICE_PHRASES = {
    "gnu general public license version 2": "gpl-2",
    "gnu general public license version 3": "gpl-3",
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl-3",
    "mozilla public license version 2": "mpl-2",
    "eclipse public license": "epl",
    "boost software license": "bsl-1",
    "bsd 2 clause": "bsd-2-clause",
    "bsd 3 clause": "bsd-3-clause",
    "redistribution and use in source and binary forms": "bsd",
    "permission is hereby granted free of charge to any person obtaining a copy": "mit",
    "released under the isc license": "isc",
    "this is free and unencumbered software released into the public domain": "unlicense",
    "cc by sa": "cc-by-sa",
    "cc by nd": "cc-by-nd",
    "cc0 1 0 universal": "cc0",
    "creative commons attribution": "cc-by",
    "all rights reserved": "all-rights-reserved",
}
WEAK = {"all-rights-reserved"}
#: Licences that ask for little more than a notice.
PERMISSIVE = frozenset({"mit", "apache-2", "bsd", "bsd-2-clause", "bsd-3-clause", "isc", "bsl-1", "unlicense", "cc0", "cc-by", "zlib", "0bsd", "wtfpl"})
TAG = "spdx license identifier"

#: Identifiers by their usual spelling in lower case -> label.
IDENTIFIERS = {
    "mit": "mit", "apache-2.0": "apache-2", "bsd-2-clause": "bsd-2-clause", "bsd-3-clause": "bsd-3-clause", "isc": "isc",
    "gpl-2.0": "gpl-2", "gpl-2.0-only": "gpl-2", "gpl-2.0-or-later": "gpl-2", "gpl-3.0": "gpl-3", "gpl-3.0-only": "gpl-3",
    "gpl-3.0-or-later": "gpl-3", "lgpl-2.1": "lgpl", "lgpl-2.1-only": "lgpl", "lgpl-2.1-or-later": "lgpl", "lgpl-3.0-only": "lgpl",
    "agpl-3.0": "agpl-3", "agpl-3.0-only": "agpl-3", "agpl-3.0-or-later": "agpl-3", "mpl-2.0": "mpl-2", "epl-2.0": "epl",
    "bsl-1.0": "bsl-1", "unlicense": "unlicense", "cc0-1.0": "cc0", "cc-by-4.0": "cc-by", "cc-by-sa-4.0": "cc-by-sa",
    "cc-by-nc-4.0": "cc-by-nc", "cc-by-nd-4.0": "cc-by-nd",
    "gpl-1.0-only": "gpl-1", "gpl-1.0-or-later": "gpl-1", "lgpl-2.0-only": "lgpl", "lgpl-2.0-or-later": "lgpl", "lgpl-3.0": "lgpl",
    "lgpl-3.0-or-later": "lgpl", "mpl-1.1": "mpl-1", "mpl-2.0-no-copyleft-exception": "mpl-2", "epl-1.0": "epl", "apache-1.1": "apache-1",
    "artistic-2.0": "artistic", "cddl-1.0": "cddl", "eupl-1.2": "eupl", "zlib": "zlib", "0bsd": "0bsd", "wtfpl": "wtfpl", "ofl-1.1": "ofl",
    "bsd-4-clause": "bsd-4-clause", "mit-0": "mit", "cc-by-3.0": "cc-by", "cc-by-sa-3.0": "cc-by-sa", "cc-by-nc-sa-4.0": "cc-by-nc-sa",
    "cc-by-nc-nd-4.0": "cc-by-nc-nd",
}

_FOLD = bytes(c + 32 if 0x41 <= c <= 0x5A else 0x20 if c < 0x80 and not (0x30 <= c <= 0x39 or 0x61 <= c <= 0x7A) else c for c in range(256))
_TAG = re.compile(rb"spdx[^0-9a-z\x80-\xff]+license[^0-9a-z\x80-\xff]+identifier[ \t]*:?[ \t]*", re.I)
_LINE_END = re.compile(rb"[\r\n]")
_PIECE = re.compile(r"\(|\)|[A-Za-z0-9][A-Za-z0-9.+-]*|\S")
_RANK = {"or": 1, "and": 2, "with": 3}


def to_postfix(expression: str) -> list[str]:
    """Shunting-yard: ``with`` binds before ``and``, ``and`` before ``or``. ValueError if it is no expression.

    The text after a tag may go on with comment ends or prose: reading stops at the first piece that cannot
    continue a complete expression.
    """
    out, waiting, operand_next, depth = [], [], True, 0
    for piece in _PIECE.findall(expression):
        low = piece.lower()
        if operand_next:
            if piece == "(":
                waiting.append("(")
                depth += 1
            elif re.match(r"[A-Za-z0-9]", piece) and low not in _RANK:
                out.append(piece)
                operand_next = False
            else:
                raise ValueError(f"an identifier is missing before {piece!r}")
        elif low in _RANK:
            while waiting and waiting[-1] != "(" and _RANK[waiting[-1]] >= _RANK[low]:
                out.append(waiting.pop())
            waiting.append(low)
            operand_next = True
        elif piece == ")" and depth:
            while waiting[-1] != "(":
                out.append(waiting.pop())
            waiting.pop()
            depth -= 1
        elif depth:
            raise ValueError(f"unexpected {piece!r}")
        else:
            break
    if operand_next or depth:
        raise ValueError("the expression is not complete")
    return out + waiting[::-1]


def label_of(identifier: str) -> str:
    """Label of an identifier; a sentence's full stop and a trailing plus do not belong to it."""
    low = identifier.lower().rstrip(".-").rstrip("+")
    return IDENTIFIERS.get(low, low)


def _folded(postfix: list[str], leaf, either, both, exception):
    stack: list = []
    for item in postfix:
        if item in _RANK and len(stack) >= 2:
            right, left = stack.pop(), stack.pop()
            stack.append({"or": either, "and": both, "with": exception}[item](left, right))
        else:
            stack.append(leaf(item))
    if len(stack) != 1:
        raise ValueError("the expression is not complete")
    return stack[0]


def licences(postfix: list[str]) -> list[str]:
    """The licences that an expression names, in order; one with an exception is a licence of its own."""
    parts = _folded(
        postfix, lambda x: ((label_of(x), None), None), lambda a, b: (a, b), lambda a, b: (a, b), lambda a, b: ("with", a, b)
    )
    out: dict[str, None] = {}
    todo: list[tuple] = [(parts, ())]
    while todo:
        part, exceptions = todo.pop()
        if part[0] == "with":
            todo.append((part[1], (*exceptions, "+".join(sorted(set(_leaves(part[2])))))))
        elif part[1] is None:
            out[" with ".join([part[0][0], *exceptions])] = None
        else:
            todo += [(part[1], exceptions), (part[0], exceptions)]
    return list(out)


def _leaves(part: tuple) -> list[str]:
    out, todo = [], [part]
    while todo:
        part = todo.pop()
        if part[0] != "with" and part[1] is None:
            out.append(part[0][0])
        else:
            todo += list(part[-2:])
    return out


def satisfied(postfix: list[str], accepted: frozenset[str] = PERMISSIVE) -> bool:
    """Whether licences of ``accepted`` alone meet an expression; an exception only adds rights, so its licence decides."""
    return _folded(postfix, lambda x: label_of(x) in accepted, lambda a, b: a or b, lambda a, b: a and b, lambda a, _: a)


@lru_cache(maxsize=1)
def _automaton():
    import ahocorasick

    machine = ahocorasick.Automaton()
    for phrase, label in {**NOTICE_PHRASES, **BASE_PHRASES}.items():
        machine.add_word(f" {phrase} ", (phrase in BASE_PHRASES, len(phrase) + 1, label))
    machine.add_word(f" {TAG} ", (False, len(TAG) + 1, None))
    machine.make_automaton()
    return machine


def scan(text: bytes | None) -> tuple[int, int, int | None, int | None, str, str, float, list[str], bool | None]:
    """n_words, n_base, first_word, last_word, base_labels, labels, score, expressions in postfix form, accepted."""
    if not text:
        return 0, 0, None, None, "", "", 0.0, [], None
    words = text.translate(_FOLD).split()  # splits at ASCII white space only
    flat = f" {b' '.join(words).decode('utf-8')} "
    base, extra, starts, tagged, strong = set(), set(), [], False, False
    at = word = 0  # spaces before a place of the flat text
    for end, (is_base, back, label) in _automaton().iter(flat):
        if label is None:
            tagged = True
        elif is_base:
            base.add(label)
            place = end - back
            word += flat.count(" ", at, place) if place >= at else -flat.count(" ", place, at)
            at = place
            starts.append(word)
        else:
            extra.add(label)
            strong |= label not in WEAK
    expressions, accepted = [], None
    if tagged:
        hits = list(_TAG.finditer(text))
        for hit, stop in zip(hits, [*(h.start() for h in hits[1:]), len(text)], strict=True):
            line = _LINE_END.search(text, hit.end(), stop)
            try:
                postfix = to_postfix(text[hit.end() : line.start() if line else stop].decode("utf-8", "replace"))
                extra.update(licences(postfix))
                accepted = satisfied(postfix) and accepted is not False
                expressions.append(" ".join(postfix))
            except ValueError:
                continue
    score = 1.0 if expressions else 0.9 if base or strong else 0.5 if extra or tagged else 0.0
    first, last = (min(starts), max(starts)) if starts else (None, None)
    return len(words), len(starts), first, last, ",".join(sorted(base)), ",".join(sorted(base | extra)), score, expressions, accepted


def license_scan(docs: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """Per row: id, word and place counts, labels, score and the expressions found."""
    ship_code(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()
    types = [pa.int64(), pa.int64(), pa.int64(), pa.int64(), pa.string(), pa.string(), pa.float64(), pa.list_(pa.string()), pa.bool_()]
    names = ["n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "expressions", "accepted"]

    def run(batches):
        for batch in slices(batches, 1):
            found = [scan(t.as_py()) for t in batch.column(1).cast(pa.large_binary())]
            columns = zip(*found, strict=True) if found else [[]] * len(names)
            yield pa.RecordBatch.from_arrays(
                [batch.column(0), *(pa.array(list(c), t) for c, t in zip(columns, types, strict=True))], names=[id_col, *names]
            )

    return docs.select(id_col, "text").mapInArrow(
        run,
        f"{id_col} {kind}, n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, expressions array<string>, accepted boolean",
    )
