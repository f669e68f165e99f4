"""Line-first cleaning: rules on single lines first, then documents that lose too much of their text.

Every line is judged alone: empty of words (kept, it carries no text), punctuation (four words or more without
a closing mark at the end), navigation (short, begins with a menu word and has no closing mark), boilerplate
(cookie, copyright, sign-up notices), list debris (most words are separators or carry a trailing symbol),
shouting (capitals only, over some length) and repetition of one word. Menu words and notices are those of
the corpus's four languages. Lines that fail are removed. The document is then rejected if the base measures
fail or if less than ``min_kept`` of its word characters are left.

Nulls and texts without words: all measures 0, ``base_failed`` true (fewer than ten words), cleaned text
empty. Repeated rows and ties: each row is judged by itself. Extra columns are kept by :func:`clean_lines`.
"""

from __future__ import annotations

import re

import numpy as np
from pyspark.sql import DataFrame, SparkSession

from privmine.llm.common import map_columns, slices, tidy
from privmine.session import prepare, table

WORD = re.compile(r"[^\x20\x09-\x0D]+")
SYMBOLS = re.compile(r"[#*$%&|<>]")
#: Marks that end a line of prose, marks around words of a menu, menu words, notices.
CLOSING = ".!?\u2026:;\"'\u201d\u2019\u00bb)]\u3002\uff01\uff1f"
AROUND = ".,:;|/\\<>\u00bb\u00ab\u203a\u2039-\u2013\u2014\u2022\u00b7*()[]\"'"
MENU = (
    "home", "menu", "login", "log in", "sign in", "sign up", "next", "previous", "back to top", "skip to content", "share", "tweet", "read more",
    "accueil", "connexion", "se connecter", "suivant", "précédent", "retour", "partager", "lire la suite", "haut de page",
    "startseite", "menü", "anmelden", "weiter", "zurück", "nach oben", "teilen", "weiterlesen", "mehr lesen",
    "inicio", "menú", "iniciar sesión", "siguiente", "anterior", "volver arriba", "compartir", "leer más",
)
NOTICES = (
    "all rights reserved", "cookie policy", "accept cookies", "accept all cookies", "terms of use", "terms of service", "privacy policy", "subscribe to our newsletter", "enable javascript",
    "tous droits réservés", "politique de confidentialité", "conditions d'utilisation", "accepter les cookies", "mentions légales",
    "alle rechte vorbehalten", "datenschutzerklärung", "nutzungsbedingungen", "cookies akzeptieren", "newsletter abonnieren",
    "todos los derechos reservados", "política de privacidad", "términos de uso", "términos de servicio", "aceptar cookies", "aceptar las cookies",
)
DEBRIS = re.compile(r"(?:[#*$%&|<>]|!!)[.,]?$")

WINDOW = 5


def repeated_words(words: list[str]) -> int:
    """Words that lie in a window of five words which the text holds at least twice."""
    n = len(words) - WINDOW + 1
    if n < 2:
        return 0
    ids: dict[str, int] = {}
    codes = np.fromiter((ids.setdefault(w, len(ids)) for w in words), np.int64, len(words))
    if len(ids) < 6000:  # five numbers under 6000 fit into 63 bits, so equal keys are equal windows
        key = codes[:n].copy()
        for k in range(1, WINDOW):
            key = key * 6000 + codes[k : k + n]
    else:  # renumber after each word, which keeps keys exact for any vocabulary
        key = codes[:n]
        for k in range(1, WINDOW):
            key = np.unique(key * len(ids) + codes[k : k + n], return_inverse=True)[1].astype(np.int64)
    order = np.argsort(key, kind="stable")
    equal = key[order][1:] == key[order][:-1]
    if not equal.any():
        return 0
    twice = np.zeros(n, bool)
    twice[order[1:][equal]] = True
    twice[order[:-1][equal]] = True
    cover = np.zeros(len(words) + 1, np.int64)
    np.add.at(cover, np.flatnonzero(twice), 1)
    np.add.at(cover, np.flatnonzero(twice) + WINDOW, -1)
    return int((np.cumsum(cover[:-1]) > 0).sum())


def navigates(words: list[str]) -> bool:
    """Whether the first words are those of a menu."""
    bare = [w for w in (w.strip(AROUND) for w in words) if w]
    return any(" ".join(bare[:n]).lower() in MENU for n in (1, 2, 3) if n <= len(bare))


def bad_line(words: list[str], line: str) -> bool:
    if not words:
        return False
    closed = words[-1][-1] in CLOSING
    if len(words) >= 4 and not closed or len(words) <= 8 and not closed and navigates(words):
        return True
    if len(words) <= 40 and any(map(line.lower().__contains__, NOTICES)):
        return True
    if len(words) < 4:
        return False
    debris = sum(1 for w in words if not w[-1].isalnum() and DEBRIS.search(w))
    if debris >= 0.3 * len(words):
        return True
    if len(words) >= 8 and len(set(words)) <= 0.15 * len(words):
        return True
    return len(words) >= 8 and line.upper() == line and line.lower() != line


def measure(text: str | None, min_kept: float) -> tuple:
    text = text or ""
    words = WORD.findall(text)
    chars = sum(map(len, words))
    symbols = sum(map(text.count, "#*$%&|<>"))
    seen: set[str] = set()
    copies, lost, kept_lines = 0, 0, []
    for line in text.split("\n"):
        own = WORD.findall(line)
        if own:
            if line in seen:
                copies += 1
            seen.add(line)
            if bad_line(own, line):
                lost += sum(map(len, own))
                continue
        kept_lines.append(line)
    repeats = repeated_words(words)
    failed = len(words) < 10 or 100 * repeats > 20 * len(words)
    kept = not failed and chars - lost >= min_kept * chars
    return len(words), chars, symbols, copies, repeats, failed, kept, lost, "\n".join(kept_lines)


COUNTS = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed", "kept", "lost_chars", "clean_text")
SCHEMA = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, lost_chars long"


def score_lines(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", min_kept: float = 0.7, with_text: bool = False) -> DataFrame:
    """Measures and verdict of each row, and the text without its failing lines if asked for."""
    prepare(docs.sparkSession)
    names = COUNTS if with_text else COUNTS[:-1]

    def run(ids, texts):
        rows = [measure(t, min_kept) for t in texts]
        return {id_col: ids} | {name: [r[k] for r in rows] for k, name in enumerate(names)}

    kind = docs.schema[id_col].dataType.simpleString()
    return map_columns(docs, [id_col, text_col], f"`{id_col}` {kind}, {SCHEMA}" + ", clean_text string" * with_text, run)


def keep_good(docs: DataFrame, text_col: str = "text", min_kept: float = 0.7) -> DataFrame:
    """The rows of ``docs`` that pass, all columns as they were except that failing lines are gone from the text."""
    import pyarrow as pa
    from pyspark.sql.pandas.types import to_arrow_schema

    prepare(docs.sparkSession)
    at, arrow = docs.columns.index(text_col), to_arrow_schema(docs.schema)

    def run(batches):
        for part in slices(batches):
            rows = [measure(t, min_kept) for t in part.column(at).to_pylist()]
            columns = list(part.columns)
            columns[at] = pa.array([r[8] for r in rows], arrow[at].type)
            whole = pa.RecordBatch.from_arrays([c.cast(f.type) for c, f in zip(columns, arrow)], schema=arrow)
            yield whole.filter(pa.array([r[6] for r in rows], pa.bool_()))

    return docs.mapInArrow(tidy(run), docs.schema)


def op6_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return score_lines(table(spark, sf_dir, "documents"))


def listed(values: tuple[str, ...]) -> str:
    return "[" + ", ".join("'" + x.replace("'", "''") + "'" for x in values) + "]"


#: The same result in DuckDB.
ORACLE_SQL = r"""with
docs as (select row_number() over () as k, doc_id, coalesce(text, '') as text from documents),
split as (select k, line, list_filter(string_split_regex(line, '[\x20\x09-\x0D]+'), lambda x: x <> '') as w from (select k, unnest(string_split(text, chr(10))) as line from docs)),
lines as (select *, len(w) > 0 and contains(CLOSING, right(w[len(w)], 1)) as closed, list_filter(list_transform(w, lambda x: trim(x, AROUND)), lambda x: x <> '') as bare from split),
judged as (select k, line, w, len(w) > 0 and (
    (len(w) >= 4 and not closed)
    or (len(w) <= 8 and not closed and len(bare) > 0 and list_has_any(MENU, [lower(array_to_string(bare[1:1], ' ')), lower(array_to_string(bare[1:2], ' ')), lower(array_to_string(bare[1:3], ' '))]))
    or (len(w) <= 40 and len(list_filter(NOTICES, lambda x: contains(lower(line), x))) > 0)
    or (len(w) >= 4 and len(list_filter(w, lambda x: regexp_matches(x, '([#*$%&|<>]|!!)[.,]?$'))) >= 0.3 * len(w))
    or (len(w) >= 8 and len(list_distinct(w)) <= 0.15 * len(w))
    or (len(w) >= 8 and upper(line) = line and lower(line) <> line)) as bad,
  coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) as chars from lines),
totals as (select k, sum(len(w)) as n_words, sum(chars) as word_chars, sum(chars) filter (bad) as lost, count(*) filter (len(w) > 0) - count(distinct line) filter (len(w) > 0) as n_dup_lines from judged group by k),
words as (select k, list_filter(string_split_regex(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') as w from docs),
windows as (select k, i, array_to_string(list_slice(w, i, i + 4), ' ') as five from (select k, w, unnest(range(1, len(w) - 3)) as i from words)),
twice as (select k, i from windows join (select k, five from windows group by k, five having count(*) > 1) using (k, five)),
covered as (select k, count(distinct i + j) as n from twice, range(5) r(j) group by k),
base as (select d.doc_id, cast(t.n_words as bigint) as n_words, cast(t.word_chars as bigint) as word_chars, len(regexp_extract_all(d.text, '[#*$%&|<>]')) as n_symbols, t.n_dup_lines, coalesce(c.n, 0) as n_repeat_words, cast(coalesce(t.lost, 0) as bigint) as lost_chars from docs d join totals t using (k) left join covered c using (k)),
failed as (select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from base)
select *, not base_failed and word_chars - lost_chars >= 0.7 * word_chars as kept from failed""".replace("CLOSING", listed((CLOSING,))[1:-1]).replace("AROUND", listed((AROUND,))[1:-1]).replace("MENU", listed(MENU)).replace("NOTICES", listed(NOTICES))
