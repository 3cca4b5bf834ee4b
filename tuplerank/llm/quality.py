"""Line-first cleaning: judge every line, drop failures, then judge the loss.

Lines are the \\n-split parts of a text. Words are runs of anything but
``[\\x20\\x09-\\x0D]``. A line without a word always stays. A line with w words
fails when one of these holds:

* punctuation: its last word does not end in closing punctuation
  (``TERMINAL``), or it has two or more ``!`` and at least one for two words;
* navigation: it has a separator (``SEPARATORS``) for every four words or more,
  or is one of ``MENU`` with one of ``MENU_ENDS``, after trimming and lower-casing A-Z;
* symbols: it has three or more of ``[#*$%&|<>]`` and one for four words or more;
* boilerplate: lower-cased (A-Z) it contains one of ``BOILERPLATE``. Both lists are English, French, German, Spanish.

A document is rejected when its base counts fail (fewer than 50 words, or more
than half its words lie in repeated 3-word windows) or when the failed lines hold
more than ``MAX_LOSS_PERCENT`` of its word characters.
"""

from __future__ import annotations

import re

import numpy as np
import pandas as pd
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

# Fixed values.
TERMINAL = ".!?…:;\"'”’»)]"
SEPARATORS = "|•·»›>"
MENU = (
    "home", "menu", "login", "log in", "sign in", "sign up", "register", "search",
    "next", "previous", "back to top", "read more", "share", "skip to content",
    "site map", "sitemap", "contact us", "about us", "next page",
    "accueil", "connexion", "se connecter", "s'inscrire", "rechercher", "suivant", "précédent",
    "haut de page", "lire la suite", "partager", "aller au contenu", "plan du site", "contactez-nous", "page suivante",
    "startseite", "anmelden", "registrieren", "suche", "weiter", "zurück", "nach oben", "weiterlesen",
    "teilen", "zum inhalt springen", "seitenübersicht", "kontakt", "nächste seite",
    "inicio", "menú", "iniciar sesión", "registrarse", "buscar", "siguiente", "anterior", "volver arriba",
    "leer más", "compartir", "ir al contenido", "mapa del sitio", "contacto", "sobre nosotros", "página siguiente",
)
#: What may follow a menu entry on its line.
MENU_ENDS = ("", ".", ":", "…")
BOILERPLATE = (
    "lorem ipsum", "enable javascript", "javascript is disabled", "cookie policy",
    "we use cookies", "privacy policy", "terms of service", "terms of use",
    "subscribe to our newsletter", "all rights reserved",
    "activer javascript", "nous utilisons des cookies", "politique de cookies", "politique de confidentialité",
    "conditions d'utilisation", "abonnez-vous à notre newsletter", "tous droits réservés",
    "javascript aktivieren", "wir verwenden cookies", "cookie-richtlinie", "datenschutzerklärung",
    "nutzungsbedingungen", "abonnieren sie unseren newsletter", "alle rechte vorbehalten",
    "habilite javascript", "utilizamos cookies", "política de cookies", "política de privacidad",
    "condiciones de uso", "suscríbase a nuestro boletín", "todos los derechos reservados",
)
SYMBOLS = "#*$%&|<>"
MIN_WORDS = 50
MAX_REPEAT_PERCENT = 50
MAX_LOSS_PERCENT = 50

_BOILER = re.compile("|".join(map(re.escape, BOILERPLATE)).encode())
_MENU = {(m + e).encode() for m in MENU for e in MENU_ENDS}
_NO_SYMBOL = bytes(set(range(256)) - set(SYMBOLS.encode()))
_TERMINAL = tuple(c.encode() for c in TERMINAL)
_SEPARATORS = [c.encode() for c in SEPARATORS]
_FOLLOW = bytes(range(0x80, 0xC0))  # bytes that continue a code point

FIELDS = (
    "n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, "
    "base_failed boolean, n_bad_lines long, lost_chars long, kept boolean, cleaned string"
)


def code_points(words: list[bytes]) -> int:
    """Code points in UTF-8 words."""
    return len(b"".join(words).translate(None, _FOLLOW))


def count_symbols(data: bytes) -> int:
    return len(data.translate(None, _NO_SYMBOL))


def repeated_words(words: list[bytes]) -> int:
    """How many words lie in a 3-word window that occurs twice or more."""
    n = len(words)
    if n < 4:
        return 0
    number: dict[bytes, int] = {}
    ids = np.fromiter((number.setdefault(w, len(number)) for w in words), np.int64, n)
    base = len(number)
    if base < 2_000_000:
        keys = (ids[:-2] * base + ids[1:-1]) * base + ids[2:]
        _, back, count = np.unique(keys, return_inverse=True, return_counts=True)
    else:
        wide = np.stack([ids[:-2], ids[1:-1], ids[2:]], axis=1)
        _, back, count = np.unique(wide, axis=0, return_inverse=True, return_counts=True)
    if count.max() < 2:
        return 0
    twice = count[back.ravel()] > 1
    inside = np.zeros(n, dtype=bool)
    for shift in range(3):
        inside[shift : n - 2 + shift] |= twice
    return int(inside.sum())


def line_fails(line: bytes, words: list[bytes]) -> bool:
    w = len(words)
    if not words[-1].endswith(_TERMINAL):
        return True
    shouts = line.count(b"!")
    if shouts >= 2 and 2 * shouts >= w:
        return True
    marks = sum(line.count(s) for s in _SEPARATORS)
    if marks and 4 * marks >= w:
        return True
    symbols = count_symbols(line)
    if symbols >= 3 and 4 * symbols >= w:
        return True
    low = line.lower()
    return low.strip() in _MENU or _BOILER.search(low) is not None


def judge(text: str | None) -> tuple:
    """One document's counts, verdict and cleaned text; null counts as no words.

    Null and empty texts: zero words, base_failed, not kept, cleaned null and
    empty. The whole text is read whatever its length.
    """
    if text is None:
        return 0, 0, 0, 0, 0, True, 0, 0, False, None
    data = text.encode("utf-8", "surrogatepass")
    words = data.split()
    seen: set[bytes] = set()
    stay: list[bytes] = []
    dup = bad = lost = 0
    for line in data.split(b"\n"):
        inner = line.split()
        if not inner:
            stay.append(line)
            continue
        if line in seen:
            dup += 1
        else:
            seen.add(line)
        if line_fails(line, inner):
            bad += 1
            lost += code_points(inner)
        else:
            stay.append(line)
    n, chars, repeat = len(words), code_points(words), repeated_words(words)
    failed = n < MIN_WORDS or 100 * repeat > MAX_REPEAT_PERCENT * n
    kept = not failed and 100 * lost <= MAX_LOSS_PERCENT * chars
    cleaned = text if not bad else b"\n".join(stay).decode("utf-8", "surrogatepass")
    return n, chars, count_symbols(data), dup, repeat, failed, bad, lost, kept, cleaned


def judge_column(text: str = "text", with_text: bool = True) -> Column:
    """Struct column of ``FIELDS`` for a text column (without ``cleaned`` if not wanted)."""
    names = [f.split()[0] for f in FIELDS.split(", ")]
    names = names if with_text else names[:-1]
    schema = FIELDS if with_text else FIELDS.rpartition(", ")[0]

    @F.pandas_udf(schema)
    def line_first(texts: pd.Series) -> pd.DataFrame:
        rows = [judge(t if isinstance(t, str) else None)[: len(names)] for t in texts]
        return pd.DataFrame(rows, columns=names)

    # not evaluated twice where a filter and a projection use it
    return line_first.asNondeterministic()(F.col(text))


def clean(docs: DataFrame, text: str = "text", key: str = "doc_id") -> DataFrame:
    """(key, every field of ``FIELDS``) per row; other columns are not read."""
    return docs.select(F.col(key), judge_column(text).alias("q")).select(key, "q.*")


ORACLE_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents
), w AS (
  SELECT rid, doc_id, text, regexp_extract_all(text, '[^\x20\x09-\x0D]+') AS ws FROM d
), t AS (
  SELECT rid, i, [ws[i], ws[i+1], ws[i+2]] AS tri
  FROM (SELECT rid, ws, unnest(range(1, len(ws) - 1)) AS i FROM w WHERE len(ws) >= 3)
), r AS (
  SELECT rid, i, count(*) OVER (PARTITION BY rid, tri) AS n FROM t
), rep AS (
  SELECT rid, count(DISTINCT j) AS n_repeat_words
  FROM (SELECT rid, unnest([i, i+1, i+2]) AS j FROM r WHERE n >= 2) GROUP BY rid
), l AS (
  SELECT rid, pos, line, regexp_extract_all(line, '[^\x20\x09-\x0D]+') AS lw
  FROM (SELECT rid, unnest(string_split(text, chr(10))) AS line,
               unnest(range(1, len(string_split(text, chr(10))) + 1)) AS pos FROM d)
), lx AS (
  SELECT rid, line, len(lw) AS w, len(array_to_string(lw, '')) AS chars,
         row_number() OVER (PARTITION BY rid, line ORDER BY pos) AS nth,
         regexp_matches(lw[-1], '[.!?…:;"''”’»)\]]$') AS closed,
         len(regexp_replace(line, '[^!]', '', 'g')) AS shouts,
         len(regexp_replace(line, '[^|•·»›>]', '', 'g')) AS marks,
         len(regexp_replace(line, '[^#*$%&|<>]', '', 'g')) AS syms,
         translate(line, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') AS low
  FROM l WHERE len(lw) > 0
), lf AS (
  SELECT rid, chars, nth,
         NOT closed OR (shouts >= 2 AND 2*shouts >= w) OR (marks > 0 AND 4*marks >= w)
         OR (syms >= 3 AND 4*syms >= w)
         OR regexp_replace(low, '^[\x20\x09-\x0D]+|[\x20\x09-\x0D]+$', '', 'g') IN ({menu})
         OR regexp_matches(low, '{boiler}') AS bad
  FROM lx
), la AS (
  SELECT rid, sum((nth > 1)::INT) AS n_dup_lines, sum(chars) AS chars,
         sum(CASE WHEN bad THEN chars ELSE 0 END) AS lost
  FROM lf GROUP BY rid
), f AS (
  SELECT w.doc_id, len(ws)::BIGINT AS n_words, coalesce(la.chars, 0)::BIGINT AS word_chars,
         len(regexp_replace(text, '[^#*$%&|<>]', '', 'g'))::BIGINT AS n_symbols,
         coalesce(la.n_dup_lines, 0)::BIGINT AS n_dup_lines,
         coalesce(rep.n_repeat_words, 0)::BIGINT AS n_repeat_words,
         coalesce(la.lost, 0)::BIGINT AS lost
  FROM w LEFT JOIN la USING (rid) LEFT JOIN rep USING (rid)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words,
       (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AS base_failed,
       NOT (n_words < 50 OR 100 * n_repeat_words > 50 * n_words) AND 100 * lost <= 50 * word_chars AS kept
FROM f
"""


def _quoted(texts) -> list[str]:
    return [t.replace("'", "''") for t in texts]


ORACLE_SQL = ORACLE_SQL.replace("{menu}", ", ".join(f"'{m}{e}'" for m in _quoted(MENU) for e in MENU_ENDS))
ORACLE_SQL = ORACLE_SQL.replace("{boiler}", "|".join(_quoted(BOILERPLATE)))
