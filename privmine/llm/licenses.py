"""License scans: an Aho-Corasick automaton over normalised words, and licence expressions.

A text is normalised to its words joined by single spaces, so that one pass of the automaton finds every
place where the words of a phrase stand consecutively, overlaps included. Identifier tags
(``SPDX-License-Identifier:``) are found in the same pass; the expression behind a tag is read from the
original text and evaluated by a shunting-yard parser: ``with`` binds before ``and``, ``and`` before ``or``.

Null and empty texts have no words, no places, empty label strings and score 0. Ties between labels are
settled by sorting. Repeated rows get equal results. A broken expression adds no label.
"""

from __future__ import annotations

import re

from pyspark.sql import DataFrame, SparkSession

from privmine.llm.common import LOWER_ASCII, map_columns
from privmine.session import prepare, table

#: The base phrases with their labels.
BASE = {"under the mit license": "mit", "apache license version 2": "apache-2", "cc by nc": "cc-by-nc"}

#: Notice phrases of the method itself, in normalised words.
NOTICES = {
    "gnu general public license version 3": "gpl-3",
    "gnu general public license version 2": "gpl-2",
    "gnu lesser general public license": "lgpl",
    "gnu affero general public license": "agpl",
    "mozilla public license version 2": "mpl-2",
    "eclipse public license": "epl",
    "permission is hereby granted free of charge to any person": "mit",
    "redistribution and use in source and binary forms": "bsd",
    "this is free and unencumbered software": "unlicense",
    "boost software license": "bsl-1",
    "cc by sa": "cc-by-sa",
    "cc by nd": "cc-by-nd",
    "all rights reserved": "proprietary",
}

#: The tag in normalised words; its expression is read from the original text.
TAG = "spdx license identifier"
TAG_TEXT = re.compile(r"(?i)spdx[^0-9a-z\x80-\U0010ffff]+license[^0-9a-z\x80-\U0010ffff]+identifier\s*:\s*([^\r\n]*)")
BREAKS = re.compile(r"[\x00-\x2F\x3A-\x60\x7B-\x7F]+")

#: Identifiers in lower case and their labels.
IDENTIFIERS = {
    "mit": "mit", "apache-2.0": "apache-2", "gpl-2.0": "gpl-2", "gpl-2.0-only": "gpl-2", "gpl-2.0-or-later": "gpl-2", "gpl-3.0": "gpl-3",
    "gpl-3.0-only": "gpl-3", "gpl-3.0-or-later": "gpl-3", "lgpl-2.1": "lgpl", "lgpl-3.0": "lgpl", "agpl-3.0": "agpl", "mpl-2.0": "mpl-2",
    "bsd-2-clause": "bsd", "bsd-3-clause": "bsd", "epl-2.0": "epl", "isc": "isc", "unlicense": "unlicense", "bsl-1.0": "bsl-1",
    "cc-by-4.0": "cc-by", "cc-by-sa-4.0": "cc-by-sa", "cc-by-nc-4.0": "cc-by-nc", "cc0-1.0": "cc0",
}

#: How freely a text under the label may be used, 1 at best; an expression takes the best of ``or`` and the worst of ``and``.
FREEDOM = {"mit": 1.0, "apache-2": 1.0, "bsd": 1.0, "isc": 1.0, "unlicense": 1.0, "cc0": 1.0, "bsl-1": 1.0, "cc-by": 0.9, "mpl-2": 0.7, "epl": 0.7, "lgpl": 0.6, "cc-by-sa": 0.5, "gpl-2": 0.4, "gpl-3": 0.4, "agpl": 0.3, "cc-by-nd": 0.2, "cc-by-nc": 0.1, "proprietary": 0.0}
BINDING = {"or": 1, "and": 2, "with": 3}


def to_postfix(expression: str) -> list[str]:
    """Operators after their operands; raises ValueError on a broken expression."""
    out: list[str] = []
    held: list[str] = []
    operand = True
    for token in re.findall(r"[()]|[A-Za-z0-9.+:-]+", expression):
        kind = token.lower()
        if kind in BINDING:
            if operand:
                raise ValueError(expression)
            while held and held[-1] != "(" and BINDING[held[-1]] >= BINDING[kind]:
                out.append(held.pop())
            held.append(kind)
            operand = True
        elif kind == "(":
            if not operand:
                raise ValueError(expression)
            held.append(kind)
        elif kind == ")":
            if operand:
                raise ValueError(expression)
            while held and held[-1] != "(":
                out.append(held.pop())
            if not held:
                raise ValueError(expression)
            held.pop()
        else:
            if not operand:
                break  # plain words follow the expression on its line
            out.append(kind)
            operand = False
    if operand or "(" in held:
        raise ValueError(expression)
    return out + held[::-1]


def evaluate(expression: str) -> tuple[set[str], float]:
    """Labels that the expression names, and its freedom."""
    stack: list[tuple[set[str], float]] = []
    for token in to_postfix(expression):
        if token not in BINDING:
            label = IDENTIFIERS.get(token.removesuffix("+"))
            stack.append(({label} if label else set(), FREEDOM.get(label, 0.5)))
            continue
        right, left = stack.pop(), stack.pop()
        if token == "with":  # an exception only widens what the licence allows
            stack.append((left[0], min(1.0, left[1] + 0.1)))
        else:
            stack.append((left[0] | right[0], (max if token == "or" else min)(left[1], right[1])))
    return stack[0]


class Scanner:
    made: Scanner | None = None

    def __init__(self):
        import ahocorasick

        self.automaton = ahocorasick.Automaton()
        for phrase in (*BASE, *NOTICES, TAG):
            self.automaton.add_word(f" {phrase} ", phrase)
        self.automaton.make_automaton()

    @classmethod
    def get(cls) -> Scanner:
        cls.made = cls.made or cls()
        return cls.made

    def scan(self, text: str) -> tuple[int, list[tuple[int, str]], list[str]]:
        """Words, places (first word and phrase), and the expressions of tags."""
        flat = BREAKS.sub(" ", text.translate(LOWER_ASCII) if not text.islower() else text).strip(" ")
        if not flat:
            return 0, [], []
        places, at, words = [], 0, 0
        flat = f" {flat} "
        for end, phrase in self.automaton.iter(flat):
            start = end - len(phrase) - 1
            if start < at:
                at, words = 0, 0
            words += flat.count(" ", at, start)
            at = start
            places.append((words, phrase))
        tags = TAG_TEXT.findall(text) if any(p == TAG for _, p in places) else []
        return flat.count(" ") - 1, places, tags


def judge(text: str | None) -> tuple:
    n_words, places, tags = Scanner.get().scan(text or "")
    base = [(w, BASE[p]) for w, p in places if p in BASE]
    labels = {label for _, label in base} | {NOTICES[p] for _, p in places if p in NOTICES}
    freedom = [FREEDOM[x] for x in labels]
    for expression in tags:
        try:
            named, free = evaluate(expression)
        except ValueError:
            continue
        labels |= named
        freedom.append(free)
    words = [w for w, _ in base]
    return n_words, len(base), min(words, default=None), max(words, default=None), ",".join(sorted({x for _, x in base})), ",".join(sorted(labels)), min(freedom, default=0.0), [f"{p}@{w}" for w, p in places]


NAMES = ("n_words", "n_base", "first_word", "last_word", "base_labels", "labels", "score", "places")
SCHEMA = "n_words long, n_base long, first_word long, last_word long, base_labels string, labels string, score double, places array<string>"


def scan_licenses(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Per row: base places and labels, all labels, the freedom of use that they leave (``score``), every place."""
    prepare(docs.sparkSession)
    kind = docs.schema[id_col].dataType.simpleString()

    def run(ids, texts):
        rows = [judge(t) for t in texts]
        return {id_col: ids} | {name: [r[k] for r in rows] for k, name in enumerate(NAMES)}

    return map_columns(docs, [id_col, text_col], f"`{id_col}` {kind}, {SCHEMA}", run)


def op5_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return scan_licenses(table(spark, sf_dir, "documents")).drop("places")


def oracle_sql() -> str:
    """The same result in DuckDB for texts without identifier tags, whose expressions SQL does not evaluate."""
    phrases = [(p, label, FREEDOM[label], True) for p, label in BASE.items()] + [(p, label, FREEDOM[label], False) for p, label in NOTICES.items()]
    rows = ", ".join(f"('{p}', '{p.split()[0]}', {len(p.split())}, '{label}', cast({free} as double), {base})" for p, label, free, base in phrases)
    return rf"""with
phrases(phrase, head, size, label, free, is_base) as (values {rows}),
words as (select row_number() over () as k, doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x00-\x2F\x3A-\x60\x7B-\x7F]+'), lambda x: x <> '') as w from documents),
heads as (select k, w, i, w[i] as head from (select k, w, unnest(range(1, len(w) + 1)) as i from words)),
places as (select k, i - 1 as spot, label, free, is_base from heads join phrases using (head) where array_to_string(list_slice(w, i, i + size - 1), ' ') = phrase),
sums as (select k, count(*) filter (is_base) as n_base, min(spot) filter (is_base) as first_word, max(spot) filter (is_base) as last_word, string_agg(distinct label, ',' order by label) filter (is_base) as base_labels, string_agg(distinct label, ',' order by label) as labels, min(free) as free from places group by k)
select doc_id, len(w) as n_words, coalesce(n_base, 0) as n_base, first_word, last_word, coalesce(base_labels, '') as base_labels, coalesce(labels, '') as labels, coalesce(free, 0.0) as score from words left join sums using (k)"""
