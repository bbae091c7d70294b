"""Line-first cleaning: rules judge each line, failing lines go, and a document that loses too much goes too.

Rules of a line that has words, in this order (the first that fires names the failure):
punctuation - no sentence ends in it, or it has more marks of ``#*$%&!|<>?`` than words.  A sentence ends with one of
``.!?:;`` before white space, quotes or the line's end, or anywhere with a full stop of another script (Chinese and
Japanese, Arabic and Urdu, Devanagari, Ethiopic, Armenian, Khmer, Burmese, Tibetan);
navigation - at least two of its words are separators and they make a fifth of its words or more;
boilerplate - it holds a stock phrase of one of the listed languages, or it equals an earlier line of the document.

A document is kept if the lines that stay hold at least half of its word characters.

Edge cases: null or empty text has no lines and no words and fails the base rule; a line without words
neither fails nor counts and stays where it is; ties and repeated rows are judged alike; an empty table
gives an empty result; the input's other columns are ignored.
"""

from __future__ import annotations

import re
from collections.abc import Iterator

import numpy as np
import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from . import textkernel as tk

MIN_WORDS, WINDOW, MAX_REPEAT_SHARE, MIN_STAYS_SHARE = 20, 8, 30, 50
# Separators that stand alone in menus, stock phrases (lower case), and full stops of other scripts.
SEPARATORS = ("|", "||", ">", ">>", "»", "›", "•", "·", "::", "/", "—", "←", "→")
PHRASES = ("cookie policy", "privacy policy", "terms of use", "terms of service", "all rights reserved", "click here",
           "enable javascript", "skip to content", "sign up for our newsletter", "back to top",
           "datenschutzerklärung", "alle rechte vorbehalten", "zum inhalt springen", "hier klicken", "newsletter abonnieren",
           "politique de confidentialité", "tous droits réservés", "aller au contenu", "cliquez ici", "mentions légales",
           "política de privacidad", "todos los derechos reservados", "saltar al contenido", "haga clic aquí", "aviso legal")
STOPS = "。！？｡؟۔।॥።՜՞։។။།"
MARKS = "#*$%&!|<>?"
ENDS = rf"[.!?:;][\x22')]*([ \t-\r]|$)|[{STOPS}]"
_ENDS = re.compile(rb"[.!?:;][\x22')]*([ \t-\r]|$)|" + "|".join(STOPS).encode())
_MARKS = MARKS.encode()
_PHRASES = re.compile("|".join(map(re.escape, PHRASES)))
_SEPARATORS = frozenset(x.encode() for x in SEPARATORS)
_SYMBOL = np.zeros(256, bool)
_SYMBOL[list(b"#*$%&|<>")] = True


def failure(line: bytes, words: list[bytes], seen: set[bytes]) -> str | None:
    """The rule that a line with words breaks; None if it stays."""
    if not _ENDS.search(line) or len(line) - len(line.translate(None, _MARKS)) > len(words):
        return "punctuation"
    n = sum(w in _SEPARATORS for w in words)
    if n >= 2 and 5 * n >= len(words):
        return "navigation"
    if line in seen or _PHRASES.search(line.decode("utf-8", "replace").lower()):
        return "boilerplate"
    return None


def clean(text: bytes) -> tuple[bytes, int, int, int]:
    """The text of the lines that stay, their word bytes without continuation bytes, all such, and repeated lines."""
    stays, kept, total, repeated, seen = [], 0, 0, 0, set()
    for line in text.split(b"\n"):
        words = line.split()
        if not words:
            stays.append(line)
            continue
        chars = len(b"".join(words).decode("utf-8", "replace")) if not line.isascii() else sum(map(len, words))
        total += chars
        repeated += line in seen
        if failure(line, words, seen) is None:
            stays.append(line)
            kept += chars
        seen.add(line)
    return b"\n".join(stays), kept, total, repeated


def repeated_words(hashes: np.ndarray, first: np.ndarray, window: int = WINDOW) -> np.ndarray:
    """Words of each row that lie in a window of words found twice or more in the row; ``first`` bounds the rows."""
    n, rows = len(hashes), len(first) - 1
    runs = tk.run_hashes(hashes, window)
    if not len(runs):
        return np.zeros(rows, np.int64)
    row = np.repeat(np.arange(rows), np.diff(first))
    inside = row[: len(runs)] == row[window - 1 :]
    at = np.flatnonzero(inside)
    if not len(at):
        return np.zeros(rows, np.int64)
    keyed = runs[at] ^ tk.mix(row[at].astype(np.uint64) + np.uint64(1))
    order = np.argsort(keyed)
    same = keyed[order][1:] == keyed[order][:-1]
    twice = np.zeros(len(at), bool)
    twice[order[1:][same]] = True
    twice[order[:-1][same]] = True
    return np.bincount(row[tk.covered(at[twice], window, n)], minlength=rows)


OUT = (
    "doc_id long, n_words long, word_chars long, n_symbols long, n_dup_lines long, n_repeat_words long, base_failed boolean, kept boolean, "
    "stays_share double, clean_text string"
)


def cleaned(docs: DataFrame, texts: bool = True) -> DataFrame:
    """One row per document: measures, verdict, the share of word characters that stays, and (if ``texts``) the cleaned text."""
    names = [x.split()[0] for x in OUT.split(", ")][: 10 if texts else 9]

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            buf, offs = tk.raw(batch.column("text"))
            for i, j in tk.slices(offs):
                part, o = buf[offs[i] : offs[j]], offs[i : j + 1] - offs[i]
                s, e, first = tk.words(part, o)
                n_words = np.diff(first)
                repeats = repeated_words(tk.word_hashes(part, s, e), first)
                whole = part.tobytes()
                done = [clean(whole[a:b]) for a, b in zip(o[:-1].tolist(), o[1:].tolist(), strict=True)]
                lead = np.r_[0, np.cumsum((part & 0xC0) != 0x80)] - np.r_[0, np.cumsum(tk.SPACE[part])]
                marks = np.r_[0, np.cumsum(_SYMBOL[part])]
                kept, total = (np.array([d[k] for d in done], np.int64) for k in (1, 2))
                base = (n_words < MIN_WORDS) | (100 * repeats > MAX_REPEAT_SHARE * n_words)
                out = [batch.column("doc_id").slice(i, j - i), n_words, lead[o[1:]] - lead[o[:-1]], marks[o[1:]] - marks[o[:-1]],
                       np.array([d[3] for d in done], np.int64), repeats.astype(np.int64), base, ~base & (100 * kept >= MIN_STAYS_SHARE * total),
                       kept / np.maximum(total, 1), *([pa.array([d[0].decode() for d in done])] if texts else [])]
                yield pa.RecordBatch.from_arrays([x if isinstance(x, pa.Array) else pa.array(x) for x in out], names)

    return docs.select(F.col("doc_id").cast("long").alias("doc_id"), "text").mapInArrow(run, ", ".join(OUT.split(", ")[: len(names)]))
