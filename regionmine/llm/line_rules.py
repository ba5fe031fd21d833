"""Line-first cleaning: rules judge each line, failed lines go, and a document that loses too
much of its text goes as a whole.

Rules on a line with words, the first that holds names the failure:

- symbols: under half of its characters are letters, or there are over a third as many of
  ``#*$%&|<>`` as words;
- stutter: 8 words or more, under a quarter of them different;
- shouting: 6 words or more, all in capitals;
- navigation: three or more labels of at most four words between bars, arrows or bullets; or half
  of its words are links or mail addresses; or the line belongs to a menu, a run of three or more
  lines of at most four words that do not end a sentence, bulleted or not;
- boilerplate: phrases of licences, cookie and copyright notices, in English, German, French and
  Spanish, as whole words that are at least a fifth of the line's words;
- unfinished: 12 words or more without punctuation that ends a sentence, at the end or inside, where
  the next line does not go on in small letters (shorter ones may be headings, wrapped lines go on);
- repeated: equal to an earlier line of the document.

The document's base measures (see ``measures``) are those of repetition rules; a document fails on
fewer than 10 words or where repeated 5-word windows cover over a fifth of its words.
"""

from __future__ import annotations

import re
from collections import Counter

from pyspark.sql import DataFrame

from . import common

MIN_WORDS, MAX_REPEAT_PERCENT = 10, 20
#: Of the characters in words, the share that must survive the line rules.
MIN_KEPT = 0.5
WINDOW = 5
SPACES = " \t\n\x0b\x0c\r"
SYMBOLS = "#*$%&|<>"
END = re.compile(r"[.!?…。！？:;\"'”’»)\]]\s*$")
SENTENCE = re.compile(r"[.!?…:;]\s|[。！？]")
#: Between labels of a navigation line.
BETWEEN = re.compile(r"\s*(?:[|»›>→•·]|\t|::)\s*")
BULLET = re.compile(r"^\s*(?:[-*•‣▪·–—]|\d{1,3}[.)])\s+")
LINK = re.compile(r"^[(<\[]?(?:https?://|www\.)\S+$|^[(<]?[\w.+-]+@[\w-]+\.[\w.]+[)>]?[.,;]?$", re.IGNORECASE)
LABEL_WORDS, MENU_LINES, LONG_LINE = 4, 3, 12
#: Phrases of boilerplate lines by language.
PHRASES = {
    "en": "all rights reserved|terms of use|terms of service|terms and conditions|privacy policy|cookie policy|we use cookies|accept all cookies|enable javascript|licensed under|released under"
    "|permission is hereby granted|without warranty|general public license|apache license|mit license|click here|sign up|log in|subscribe now|subscribe to our newsletter|share this|read more|back to top|skip to content",
    "de": "alle rechte vorbehalten|nutzungsbedingungen|allgemeine geschäftsbedingungen|datenschutzerklärung|wir verwenden cookies|alle cookies akzeptieren|impressum|newsletter abonnieren|jetzt anmelden|hier klicken|weiterlesen|mehr erfahren|nach oben",
    "fr": "tous droits réservés|conditions d'utilisation|conditions générales|politique de confidentialité|nous utilisons des cookies|accepter tous les cookies|mentions légales|s'abonner à la newsletter|se connecter|cliquez ici|lire la suite|en savoir plus|haut de page",
    "es": "todos los derechos reservados|términos de uso|términos y condiciones|política de privacidad|utilizamos cookies|usamos cookies|aceptar todas las cookies|aviso legal|suscríbete al boletín|iniciar sesión|haz clic aquí|leer más|saber más|volver arriba",
}
STEMS = ("copyright", "©", *(x for phrases in PHRASES.values() for x in phrases.split("|")))
BOILERPLATE = re.compile(rf"(?<!\w)(?:{'|'.join(PHRASES.values())}|copyright (?:©|\(c\)|\d{{4}})|© ?\d{{4}})(?!\w)", re.IGNORECASE)
def measures(text: str) -> tuple[int, int, int, int, int]:
    """n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words of a whole text."""
    raw = text.encode("utf-8", "surrogatepass")
    words = raw.split()
    word_chars = len(text) - sum(map(text.count, SPACES))
    n_symbols = sum(map(text.count, SYMBOLS))
    seen: set[bytes] = set()
    dup = 0
    for line in raw.split(b"\n"):
        if line in seen:
            dup += 1
        elif line and not line.isspace():
            seen.add(line)
    return len(words), word_chars, n_symbols, dup, repeated_words(words)


def repeated_words(words: list, window: int = WINDOW) -> int:
    """Words covered by windows of words that are found twice or more in the text."""
    grams = list(zip(*(words[i:] for i in range(window))))
    if len(set(grams)) == len(grams):
        return 0
    often = Counter(grams)
    covered, to = 0, 0
    for at, gram in enumerate(grams):
        if often[gram] > 1:
            covered += at + window - max(at, to)
            to = at + window
    return covered


def line_verdict(line: str, words: list[str], follows: str = "", notices: bool = True) -> str:
    """The rule that a line with words fails by itself, or "". ``follows`` is the line after it;
    without ``notices`` no phrase of boilerplate is looked for."""
    n = len(words)
    marks = sum(map(line.count, SYMBOLS))
    labels = BETWEEN.split(line.strip()) if n > 2 and BETWEEN.search(line) else ()
    if len(labels) >= MENU_LINES and all(len(x.split()) <= LABEL_WORDS for x in labels):
        return "navigation"
    if (marks * 3 > n and n > 2) or 2 * sum(map(str.isalpha, line)) < sum(map(len, words)):
        return "symbols"
    if n >= 8 and len({w.lower().strip(".,;:!?") for w in words}) * 4 < n:
        return "stutter"
    if n >= 6 and line.upper() == line and line.lower() != line:
        return "shouting"
    if ("@" in line or "/" in line or "www" in line) and 2 * sum(bool(LINK.match(w)) for w in words) >= n:
        return "navigation"
    if notices and (found := BOILERPLATE.findall(line)) and 5 * sum(len(x.split()) for x in found) >= n:
        return "boilerplate"
    if n >= LONG_LINE and not END.search(line) and not SENTENCE.search(line):
        on = follows.lstrip()[:1]
        if not on or on.lower() != on or on.upper() == on:
            return "unfinished"
    return ""


def verdicts(text: str) -> list[str]:
    """The rule that each line fails, or "" (lines without words too)."""
    lines, small = text.split("\n"), text.lower()
    notices = any(x in small for x in STEMS)
    split = [line.split() for line in lines]
    seen: set[str] = set()
    out = []
    for k, (line, words) in enumerate(zip(lines, split)):
        if not words:
            out.append("")
        elif line in seen:
            out.append("repeated")
        else:
            seen.add(line)
            out.append(line_verdict(line, words, lines[k + 1] if k + 1 < len(lines) else "", notices))
    # menus: runs of short lines that end no sentence
    run: list[int] = []
    for k, line in enumerate([*lines, "."]):
        words = split[k] if k < len(split) else ["."]
        if words and len(words) - bool(BULLET.match(line)) <= LABEL_WORDS and not END.search(line):
            run.append(k)
        elif words:
            if len(run) >= MENU_LINES:
                for i in run:
                    out[i] = out[i] or "navigation"
            run = []
    return out


def clean(text: str) -> tuple[str, int]:
    """The lines that pass, joined again, and the characters in words of the lines that fail."""
    kept, lost = [], 0
    for line, verdict in zip(text.split("\n"), verdicts(text)):
        if verdict:
            lost += len(line) - sum(map(line.count, SPACES))
        else:
            kept.append(line)
    return "\n".join(kept), lost


def judge(docs: DataFrame) -> DataFrame:
    """doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed, kept,
    lost_chars, cleaned (the text without failed lines; null if not kept). Null text has no words
    and fails; repeated rows are judged alike; an empty table gives an empty result."""
    names = ["n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words"]

    def make():
        def work(rows):
            out = {"doc_id": rows["doc_id"]} | {c: [] for c in [*names, "base_failed", "kept", "lost_chars", "cleaned"]}
            for text in rows["text"]:
                found = measures(text)
                failed = found[0] < MIN_WORDS or 100 * found[4] > MAX_REPEAT_PERCENT * found[0]
                cleaned, lost = clean(text)
                kept = not failed and lost <= (1 - MIN_KEPT) * found[1]
                for c, v in zip([*names, "base_failed", "kept", "lost_chars", "cleaned"], [*found, failed, kept, lost, cleaned if kept else None]):
                    out[c].append(v)
            return out

        return work

    return common.arrow_map(common.text_of(docs), make, f"doc_id long, {', '.join(f'{c} long' for c in names)}, base_failed boolean, kept boolean, lost_chars long, cleaned string")
