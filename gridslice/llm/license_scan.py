"""Licence scans: phrases and identifier tags by Aho-Corasick, expressions by shunting-yard.

A text is folded to its words (A-Z lower-cased, words joined by single spaces), and one
automaton finds every listed phrase that stands on word borders.  A second automaton finds
identifier tags (``SPDX-License-Identifier:``) in the text as it is, in any case of A-Z;
what follows to the end of the line is read as a licence expression, a shunting-yard
parser brings it to postfix form, and its evaluation gives the identifiers it names and
whether it can be met with permissive ones alone.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import pandas as pd
from pyspark.sql import DataFrame
from pyspark.sql import functions as F
from pyspark.sql import types as T

from gridslice.llm.common import per_worker, text_or_empty

#: Phrases and labels of the base scan: fixed values.
BASE_PHRASES = {"mit license": "mit", "apache license": "apache", "general public license": "gpl"}

#: Further notice phrases (as words) and their labels.
NOTICE_PHRASES = {
    "apache license version 2 0": "apache-2.0",
    "licensed under cc by nc 4 0": "cc-by-nc-4.0",
    "cc by nc 4 0": "cc-by-nc-4.0",
    "cc by sa 4 0": "cc-by-sa-4.0",
    "cc by 4 0": "cc-by-4.0",
    "cc0 1 0": "cc0-1.0",
    "creative commons attribution": "cc-by",
    "creative commons zero": "cc0-1.0",
    "gnu general public license version 2": "gpl-2.0",
    "gnu general public license version 3": "gpl-3.0",
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license": "mpl",
    "eclipse public license": "epl",
    "bsd license": "bsd",
    "bsd 2 clause": "bsd-2-clause",
    "bsd 3 clause": "bsd-3-clause",
    "isc license": "isc",
    "boost software license": "bsl-1.0",
    "the unlicense": "unlicense",
    "all rights reserved": "proprietary",
    "permission is hereby granted free of charge": "mit",
    "redistribution and use in source and binary forms": "bsd",
}

#: Labels that allow use without conditions beyond notice.
PERMISSIVE = {"mit", "apache", "apache-2.0", "bsd", "bsd-2-clause", "bsd-3-clause", "isc", "bsl-1.0", "unlicense", "cc0-1.0", "cc-by", "cc-by-4.0", "0bsd", "zlib"}

#: Everything that is no word: ASCII but letters and digits.
_FOLD = str.maketrans({c: (chr(c + 32) if 65 <= c <= 90 else " ") for c in range(128) if not (48 <= c <= 57 or 97 <= c <= 122)})
_SPACES = re.compile(" +")
#: Tags before a licence expression: fixed values.
TAGS = ("spdx-license-identifier:", "license-expression:")
_LOWER = str.maketrans({c: chr(c + 32) for c in range(65, 91)})
_LINE = re.compile(r"[^\r\n]*")
_TOKEN = re.compile(r"\(|\)|[A-Za-z0-9.+-]+(?::[A-Za-z0-9.+-]+)?")
_PRECEDENCE = {"with": 3, "and": 2, "or": 1}


def fold(text: str) -> str:
    """Words joined and surrounded by single spaces."""
    return _SPACES.sub(" ", f" {text.translate(_FOLD)} ")


def to_postfix(expression: str) -> list[str]:
    """Postfix form of the longest well-formed beginning of a licence expression.

    ``with`` binds closest, then ``and``, then ``or``; operators may be in any case.
    Reading stops at the first token that cannot follow, so a comment end or prose after
    the expression does no harm; an unclosed bracket closes at the end.
    """
    out: list[str] = []
    held: list[str] = []
    operand_next = True
    for m in _TOKEN.finditer(expression):
        token, low = m[0], m[0].lower()
        if operand_next:
            if token == "(":
                held.append(token)
            elif token == ")" or low in _PRECEDENCE:
                break
            else:
                out.append(low)
                operand_next = False
        elif low in _PRECEDENCE:
            while held and held[-1] != "(" and _PRECEDENCE[held[-1]] >= _PRECEDENCE[low]:
                out.append(held.pop())
            held.append(low)
            operand_next = True
        elif token == ")" and "(" in held:
            while held[-1] != "(":
                out.append(held.pop())
            held.pop()
        else:
            break
    if operand_next:  # a dangling operator and the brackets after it are dropped
        while held and held[-1] == "(":
            held.pop()
        if held:
            held.pop()
    out += [op for op in reversed(held) if op != "("]
    return out


def evaluate(postfix: list[str]) -> tuple[set[str], bool] | None:
    """(identifiers, can be met by permissive ones); None for an empty or broken form.

    ``a or b`` is met by either, ``a and b`` by both; the exception after ``with`` adds to
    a licence and takes nothing away.
    """
    stack: list[tuple[set[str], bool]] = []
    for token in postfix:
        if token in _PRECEDENCE:
            if len(stack) < 2:
                return None
            (right, r), (left, free) = stack.pop(), stack.pop()
            stack.append((left, free) if token == "with" else (left | right, (free or r) if token == "or" else (free and r)))
        else:
            stack.append(({token}, token.rstrip("+") in PERMISSIVE))
    return stack[0] if len(stack) == 1 else None


class Scanner:
    """Automata over folded phrases, spaces included, so hits stand on borders, and over tags."""

    def __init__(self):
        import ahocorasick

        self.machine = ahocorasick.Automaton()
        for phrase in {**NOTICE_PHRASES, **BASE_PHRASES}:
            self.machine.add_word(f" {phrase} ", (phrase, BASE_PHRASES.get(phrase), NOTICE_PHRASES.get(phrase)))
        self.machine.make_automaton()
        self.tags = ahocorasick.Automaton()
        for tag in TAGS:
            self.tags.add_word(tag, tag)
        self.tags.make_automaton()

    def scan(self, text: str) -> tuple:
        words = fold(text)
        n_words = words.count(" ") - 1 if len(words) > 1 else 0
        base: list[int] = []
        base_labels: set[str] = set()
        labels: set[str] = set()
        places = []
        counted = spaces = 0
        for end, (phrase, base_label, notice) in self.machine.iter(words):
            spaces += words.count(" ", counted, end + 1)
            counted = end + 1
            first = spaces - phrase.count(" ") - 2
            places.append({"phrase": phrase, "word": first})
            if base_label:
                base.append(first)
                base_labels.add(base_label)
            if notice:
                labels.add(notice)
        expressions = []
        permissive = 0
        if ":" in text:
            read = 0  # a tag inside an expression is part of it
            for end, _ in self.tags.iter(text.translate(_LOWER)):
                if end < read:
                    continue
                line = _LINE.match(text, end + 1)
                read = line.end()
                value = evaluate(to_postfix(line[0]))
                if value:
                    expressions.append(line[0].strip())
                    labels |= value[0]
                    permissive += value[1]
        labels |= base_labels
        free = sum(x in PERMISSIVE for x in labels)
        evidence = len(places) + 2 * len(expressions)
        score = 0.0 if not evidence else evidence / (evidence + 1.0) * (1.0 if permissive or (labels and free == len(labels)) else 0.5 + 0.5 * free / max(1, len(labels)))
        return (n_words, len(base), min(base, default=None), max(base, default=None), sorted(base_labels), sorted(labels), expressions, places, float(score))


_RESULT = T.StructType(
    [
        T.StructField("n_words", T.LongType()),
        T.StructField("n_base", T.LongType()),
        T.StructField("first_word", T.LongType()),
        T.StructField("last_word", T.LongType()),
        T.StructField("base_label_list", T.ArrayType(T.StringType())),
        T.StructField("label_list", T.ArrayType(T.StringType())),
        T.StructField("expressions", T.ArrayType(T.StringType())),
        T.StructField("places", T.ArrayType(T.StructType([T.StructField("phrase", T.StringType()), T.StructField("word", T.LongType())]))),
        T.StructField("score", T.DoubleType()),
    ]
)
_NAMES = [f.name for f in _RESULT]


@F.pandas_udf(_RESULT)
def _scan(batches: Iterator[pd.Series]) -> Iterator[pd.DataFrame]:
    scanner = per_worker("licence scanner", Scanner)
    for texts in batches:
        found = pd.DataFrame([scanner.scan(t) for t in texts], columns=_NAMES)
        for c in ("first_word", "last_word"):
            found[c] = found[c].astype("Int64")
        yield found


def scan(df: DataFrame, text: str = "text") -> DataFrame:
    """Add word and phrase counts, labels, expressions, places and a score to each row.

    ``n_base``, ``first_word`` and ``last_word`` count places of base phrases (words from
    0; null where none); ``label_list`` holds base, notice and expression labels, distinct
    and sorted.  A null or empty text has no words and score 0.  Repeated rows are
    scanned alike; columns of ``df`` with these names give way.
    """
    taken = {"_found", *_NAMES}
    kept = [F.col(f"`{c}`") for c in df.columns if c.lower() not in taken]
    return df.withColumn("_found", _scan(text_or_empty(text))).select(*kept, "_found.*")
