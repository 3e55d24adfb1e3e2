"""Line-first cleaning.

Every line that holds a word is judged on its own by three rules: punctuation, navigation, boilerplate. Failing lines
are taken out, and a document that loses more than ``MAX_LOSS`` per cent of its text (code points of lines with a word)
is rejected, as is one that fails the base rules on length and repetition.

Defined cases: a null text counts as an empty one (no words, base_failed, not kept). Lines without a word are never
judged and stay where they are. A text from which nothing is removed comes back unchanged. Repeated rows are judged
each on its own; columns other than the key and the text are neither read nor needed.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from strfac.llm.common import WORD, small_batches, steady, table

MIN_WORDS = 50
MAX_REPEAT = 50
MAX_LOSS = 40
#: A line of fewer words than this needs a closing mark; longer ones may be cut sentences.
FRAGMENT_WORDS = 8
#: More marks of emphasis or markup than so many for 100 words fail a line.
MAX_MARKS = 60
MIN_SEPARATORS = 3
MAX_SEPARATORS = 25

SYMBOLS = "#*$%&|<>"
# Closing marks, marks of emphasis and markup, separators of menus.
CLOSING = ".!?:;,\"')]}…”»’%"
MARKS = "!?#*$%&|<>~^=\\"
SEPARATORS = "|»›·•>"
# Whole lines that are menu entries, and phrases of boilerplate, in lower case; English, French, Spanish, German.
MENU = "home|menu|login|log in|log out|sign in|sign up|register|subscribe|next|previous|back|search|share|read more|more|contact|contact us|about|about us|sitemap|skip to content"
MENU += "|accueil|connexion|se connecter|s'inscrire|suivant|précédent|retour|rechercher|partager|lire la suite|plan du site|nous contacter"
MENU += "|inicio|menú|iniciar sesión|registrarse|siguiente|anterior|volver|buscar|compartir|leer más|contacto|mapa del sitio"
MENU += "|startseite|menü|anmelden|abmelden|registrieren|weiter|zurück|suche|suchen|teilen|weiterlesen|kontakt|impressum"
BOILERPLATE = "all rights reserved|terms of use|terms of service|privacy policy|cookie policy|use cookies|enable javascript|lorem ipsum|licensed under|released under the|powered by|click here|copyright ©|copyright [(]c[)]"
BOILERPLATE += "|tous droits réservés|mentions légales|politique de confidentialité|conditions d.utilisation|utilise des cookies|cliquez ici"
BOILERPLATE += "|todos los derechos reservados|aviso legal|política de privacidad|política de cookies|términos de uso|utiliza cookies|haga clic aquí"
BOILERPLATE += "|alle rechte vorbehalten|datenschutzerklärung|nutzungsbedingungen|verwendet cookies|klicken sie hier"

_SPACE = "\t\n\x0b\f\r "
_ASCII_LOWER = {c: c + 32 for c in range(65, 91)}
_MENU = re.compile(f"(?:{MENU})[.:>»]?")
_BOILERPLATE = re.compile(BOILERPLATE)
_MARK = re.compile("[" + re.escape(MARKS) + "]")
_SEPARATOR = re.compile("[" + re.escape(SEPARATORS) + "]")
_CLOSING = frozenset(CLOSING)


def line_fails(line: str) -> str:
    """The first rule that a line with a word fails, or an empty string."""
    trimmed = line.strip(_SPACE)
    n = len(trimmed.encode(errors="surrogatepass").split())
    if n < FRAGMENT_WORDS and trimmed[-1] not in _CLOSING:
        return "punctuation"
    if 100 * len(_MARK.findall(trimmed)) > MAX_MARKS * n:
        return "punctuation"
    separators = len(_SEPARATOR.findall(trimmed))
    if separators >= MIN_SEPARATORS and 100 * separators > MAX_SEPARATORS * n:
        return "navigation"
    low = trimmed.translate(_ASCII_LOWER)
    if len(low) <= 20 and _MENU.fullmatch(low):
        return "navigation"
    return "boilerplate" if _BOILERPLATE.search(low) else ""


def repeated_words(codes: np.ndarray, n_codes: int) -> int:
    """Words that lie in a three-word window found at least twice."""
    n = len(codes)
    if n < 4:
        return 0
    pairs = codes[:-1] * np.int64(n_codes) + codes[1:]
    if n_codes < 2_000_000:
        keys = pairs[:-1] * np.int64(n_codes) + codes[2:]
    else:  # the product of three codes would not fit
        keys = np.unique(pairs, return_inverse=True)[1][:-1] * np.int64(n_codes) + codes[2:]
    order = np.argsort(keys, kind="stable")
    ordered = keys[order]
    same = ordered[1:] == ordered[:-1]
    twice = np.zeros(n - 2, bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    covered = np.zeros(n, bool)
    covered[:-2] |= twice
    covered[1:-1] |= twice
    covered[2:] |= twice
    return int(covered.sum())


def judge(text: str | None) -> tuple[int, int, int, int, int, bool, bool, int, int, str]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept, lines removed, their code points, what is left."""
    text = text or ""
    words = text.encode(errors="surrogatepass").split()
    seen: dict[bytes, int] = {}
    add = seen.setdefault
    codes = np.fromiter((add(w, len(seen)) for w in words), np.int64, len(words))
    n_words = len(words)
    blanks = sum(map(text.count, _SPACE))
    n_repeat = repeated_words(codes, len(seen))
    base_failed = n_words < MIN_WORDS or 100 * n_repeat > MAX_REPEAT * n_words
    lines, before, left, verdicts = text.split("\n"), set(), [], {}
    n_dup = removed = lost = total = 0
    for line in lines:
        if not line.strip(_SPACE):
            left.append(line)
            continue
        n_dup += line in before
        before.add(line)
        if line not in verdicts:
            verdicts[line] = bool(line_fails(line))
        total += len(line)
        if verdicts[line]:
            removed += 1
            lost += len(line)
        else:
            left.append(line)
    kept = not base_failed and 100 * lost <= MAX_LOSS * total
    return n_words, len(text) - blanks, sum(map(text.count, SYMBOLS)), n_dup, n_repeat, base_failed, kept, removed, lost, "\n".join(left) if removed else text


VERDICT = "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, n_removed_lines long, removed_chars long"


def clean(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", with_text: bool = True) -> DataFrame:
    """One row per document: its key, the counts, the verdict and (``with_text``) the text without failing lines."""
    small_batches(docs.sparkSession)
    names = [x.split()[0] for x in VERDICT.split(", ")] + ["clean_text"] * with_text

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        kinds = [pa.int64()] * 5 + [pa.bool_()] * 2 + [pa.int64()] * 2 + [pa.string()]
        for batch in batches:
            rows = [judge(t) for t in batch.column(1).to_pylist()]
            cols = list(zip(*rows)) if rows else [()] * 10
            yield pa.RecordBatch.from_arrays([batch.column(0), *(pa.array(c, k) for c, k in list(zip(cols, kinds))[: len(names)])], ["key", *names])

    source = docs.select(F.col(id_col).cast("long").alias("key"), F.col(text_col).cast("string").alias("text"))
    return source.mapInArrow(steady(run), f"key long, {VERDICT}" + ", clean_text string" * with_text).withColumnRenamed("key", id_col)


def op1_line_quality(spark: SparkSession, sf_dir: str) -> DataFrame:
    return clean(table(spark, sf_dir, "documents"), with_text=False)


def quality_stage(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Documents that pass, with failing lines taken out and n_chars brought up to date; the columns of ``docs``."""
    small_batches(spark)
    names, kinds = docs.columns, docs.schema
    at = names.index("text")
    size_at = names.index("n_chars") if "n_chars" in names else None

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            rows = [judge(t) for t in batch.column(at).to_pylist()]
            keep = pa.array([r[6] for r in rows], pa.bool_())
            cols = list(batch.columns)
            cols[at] = pa.array([r[9] for r in rows], cols[at].type)
            if size_at is not None:
                sizes = cols[size_at].to_pylist()
                cols[size_at] = pa.array([len(r[9]) if r[7] else n for r, n in zip(rows, sizes)], cols[size_at].type)
            yield pa.RecordBatch.from_arrays(cols, batch.schema.names).filter(keep)

    return docs.mapInArrow(steady(run), kinds)


def _quoted(text: str) -> str:
    return text.replace("'", "''")


def _class(text: str) -> str:
    return "[" + "".join(f"\\{c}" if c in "\\]^-[|" else c for c in text) + "]"


_WORDS = f"regexp_extract_all(%s, '{WORD}')"
OP1_SQL = f"""
WITH d AS (SELECT row_number() OVER () AS r, doc_id, coalesce(text, '') AS t FROM documents),
w AS (SELECT r, doc_id, t, {_WORDS % 't'} AS ws FROM d),
l AS (SELECT r, unnest(string_split(t, chr(10))) AS line, generate_subscripts(string_split(t, chr(10)), 1) AS i FROM d),
lw AS (SELECT r, i, line, trim(line, chr(9) || chr(10) || chr(11) || chr(12) || chr(13) || ' ') AS s, len({_WORDS % 'line'}) AS n FROM l WHERE len({_WORDS % 'line'}) > 0),
lv AS (
  SELECT r, line, length(line) AS size, row_number() OVER (PARTITION BY r, line ORDER BY i) > 1 AS dup,
    (n < {FRAGMENT_WORDS} AND NOT contains('{_quoted(CLOSING)}', s[-1]))
    OR 100 * len(regexp_extract_all(s, '{_quoted(_class(MARKS))}')) > {MAX_MARKS} * n
    OR (len(regexp_extract_all(s, '{_quoted(_class(SEPARATORS))}')) >= {MIN_SEPARATORS} AND 100 * len(regexp_extract_all(s, '{_quoted(_class(SEPARATORS))}')) > {MAX_SEPARATORS} * n)
    OR (length(s) <= 20 AND regexp_full_match(translate(s, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '({_quoted(MENU)})[.:>»]?'))
    OR regexp_matches(translate(s, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '{_quoted(BOILERPLATE)}') AS bad
  FROM lw),
la AS (SELECT r, count(*) FILTER (WHERE dup) AS n_dup, count(*) FILTER (WHERE bad) AS n_bad, coalesce(sum(size) FILTER (WHERE bad), 0) AS lost, sum(size) AS total FROM lv GROUP BY r),
g AS (SELECT r, i, ws[i] AS a, ws[i + 1] AS b, ws[i + 2] AS c FROM (SELECT r, ws, unnest(range(1, len(ws) - 1)) AS i FROM w WHERE len(ws) > 2)),
g2 AS (SELECT r, i FROM (SELECT r, i, count(*) OVER (PARTITION BY r, a, b, c) AS k FROM g) WHERE k > 1),
rep AS (SELECT r, count(DISTINCT p) AS n_rep FROM (SELECT r, unnest([i, i + 1, i + 2]) AS p FROM g2) GROUP BY r),
x AS (
  SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(list_sum(list_transform(ws, lambda q: length(q))), 0)::BIGINT AS word_chars,
    len(regexp_extract_all(t, '[#*$%&|<>]'))::BIGINT AS n_symbols, coalesce(n_dup, 0)::BIGINT AS n_dup_lines, coalesce(n_rep, 0)::BIGINT AS n_repeat_words,
    coalesce(n_bad, 0)::BIGINT AS n_removed_lines, coalesce(lost, 0)::BIGINT AS removed_chars, coalesce(total, 0) AS total
  FROM w LEFT JOIN la USING (r) LEFT JOIN rep USING (r))
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, (n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT} * n_words) AS base_failed,
  NOT (n_words < {MIN_WORDS} OR 100 * n_repeat_words > {MAX_REPEAT} * n_words) AND 100 * removed_chars <= {MAX_LOSS} * total AS kept, n_removed_lines, removed_chars
FROM x
"""
