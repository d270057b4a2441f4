"""Personal data: offset-preserving deobfuscation, detection and redaction.

Identifiers are first found in the text as it stands. Then a chain of transducers undoes disguises:
look-alike and wide characters, invisible ones, spelled digits, and written-out at and dot. Each output
character remembers the source characters it came from, so that what is detected in the normalised text
is reported, and redacted, at its place in the source. All scans are linear in the length of the text.

Edge cases: null and empty texts have no spans; very long texts, runs of blanks included, are scanned in
time that grows with their length; spans are listed by kind, start and end, so ties fall the same way in
every run; repeated rows get equal results; an empty table gives no rows; other columns pass through, except
that one with the name of an added column is replaced.
"""

from __future__ import annotations

import re
import unicodedata
from collections.abc import Callable, Iterable, Iterator

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .arrow_rows import map_texts
from .common import read

KINDS = ("email", "ip", "card", "phone")
LOCAL = re.compile(r"[A-Za-z0-9._%+-]*")
DOMAIN = re.compile(r"[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+")
# a match always begins at the head of a digit run, and possessive runs keep the scan linear
IP = re.compile(r"(?<![0-9])([0-9]++)\.([0-9]++)\.([0-9]++)\.([0-9]++)")
CARD = re.compile(r"[0-9](?:[\x20-]?[0-9])++")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")
NOT_DIGIT = re.compile(r"[^0-9]+")


def luhn(digits: str) -> bool:
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = ord(c) - 48
        total += d if k % 2 == 0 else (d * 2 if d < 5 else d * 2 - 9)
    return total % 10 == 0


def emails(text: str) -> Iterator[tuple[int, int]]:
    """Leftmost first: the name is the run before an at sign, cut where the match before it ends."""
    done, at = 0, text.find("@")
    while at >= 0:
        run = LOCAL.match(text[done:at][::-1]).end()
        found = DOMAIN.match(text, at + 1) if run else None
        if found:
            yield at - run, found.end()
            done = found.end()
            at = text.find("@", done)
        else:
            done, at = at + 1, text.find("@", at + 1)


def detect(text: str) -> list[tuple[int, int, int]]:
    """(kind number, start, end) of all plain identifiers."""
    out = [(0, a, b) for a, b in emails(text)] if "@" in text else []
    if not HAS_DIGIT.search(text):
        return out
    for m in IP.finditer(text) if text.count(".") >= 3 else ():
        if all(len(p.lstrip("0")) <= 3 and int(p.lstrip("0") or 0) <= 255 for p in m.groups()):
            out.append((1, m.start(), m.end()))
    for m in CARD.finditer(text):
        if m.end() - m.start() >= 13 and 13 <= len(digits := NOT_DIGIT.sub("", m[0])) <= 19 and luhn(digits):
            out.append((2, m.start(), m.end()))
    if "+" in text:
        out += [(3, m.start(), m.end()) for m in PHONE.finditer(text) if 9 <= len(NOT_DIGIT.sub("", m[0])) <= 15]
    return out


#: Letters of other alphabets, and marked or turned Latin ones, that look like a plain Latin letter.
LOOKALIKE = {
    c: plain
    for plain, alike in {
        "a": "аαɑ", "b": "ƅЬ", "c": "сϲᴄ", "d": "ԁɗ", "e": "еҽ", "f": "ſғ", "g": "ɡց", "h": "һհ", "i": "іιıɩ", "j": "јϳ", "k": "кκᴋ", "l": "ⅼӏǀ", "m": "мᴍ", "n": "ոпη",
        "o": "оοօσ", "p": "рρ", "q": "ԛգ", "r": "гᴦ", "s": "ѕꜱ", "t": "тτ", "u": "υսᴜ", "v": "νѵᴠ", "w": "ԝѡᴡ", "x": "хχ", "y": "уүγ", "z": "ᴢ",
        "A": "АΑᎪ", "B": "ВΒᏴ", "C": "СϹᏟ", "D": "Ꭰ", "E": "ЕΕᎬ", "F": "Ϝ", "G": "ԌᏀ", "H": "НΗᎻ", "I": "ІΙ", "J": "ЈᎫ", "K": "КΚᏦ", "L": "Ꮮ", "M": "МΜᎷ", "N": "Ν", "O": "ОΟՕ",
        "P": "РΡᏢ", "Q": "Ԛ", "R": "Ꭱ", "S": "ЅᏚ", "T": "ТΤᎢ", "U": "Ս", "V": "ѴᏙ", "W": "ԜᎳ", "X": "ХΧ", "Y": "ҮΥ", "Z": "ΖᏃ",
    }.items()
    for c in alike
}
INVISIBLE = "\u00ad\u034f\u061c\u200b\u200c\u200d\u200e\u200f\u2060\u2061\u2062\u2063\u2064\ufeff"
#: Dashes, dots, at and plus signs and blanks that stand for the plain ones.
SIGNS = {
    c: plain
    for plain, alike in {
        "-": "\u2010\u2011\u2012\u2013\u2014\u2015\u2212\u2043\ufe58\ufe63", ".": "\u2024\u3002\uff0e\ufe52\uff61\u06d4\u0701", "@": "\ufe6b\uff20", "+": "\uff0b\ufe62\u2795",
        " ": "\u00a0\u2002\u2003\u2004\u2005\u2006\u2007\u2008\u2009\u200a\u202f\u205f\u3000",
    }.items()
    for c in alike
}
DIGIT_WORDS = {w: str(k) for k, w in enumerate("zero one two three four five six seven eight nine".split())} | {"oh": "0"}
_WORDS = "|".join(DIGIT_WORDS)
WIDE = r"！-～\U0001d400-\U0001d7ff٠-٩۰-۹०-९⁰-ₜ①-⑳"
FOLDABLE = re.compile("[" + re.escape("".join(LOOKALIKE) + INVISIBLE + "".join(SIGNS)) + WIDE + "]")
OPEN, SHUT = r"[\[({<]", r"[\])}>]"
BRACKETED = re.compile(rf"\s?{OPEN}\s?(at|dot|@|\.)\s?{SHUT}\s?", re.I)
# a name, the word at, a domain whose dots are written out (or plain ones after a written at)
SPOKEN = re.compile(r"(?<![A-Za-z0-9._%+@-])[A-Za-z0-9._%+-]++(\s+at\s+)[A-Za-z0-9-]++(?:(?:\s+dot\s+|\.)[A-Za-z0-9-]++)+", re.I)
SPOKEN_DOT = re.compile(r"\s+dot\s+", re.I)
LONE_DOT = re.compile(r"dot(?<=\sdot)(?=\s)")
HALF_SPOKEN = re.compile(r"(?<![A-Za-z0-9._%+@-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:(?:\s+dot\s+|\.)[A-Za-z0-9-]++)+", re.I)
# a head of several figures stands close to what follows; a list of years or amounts before it does not join in
SPELLED = re.compile(rf"\b(?:plus[\s-]+)?(?:{_WORDS}|[0-9]|[0-9]++(?=[\s-]|\.\S))(?:[\s,.-]{{1,2}}(?:{_WORDS}|dot|point|[0-9]+)\b){{3,}}", re.I)
SPELLED_PART = re.compile(rf"{_WORDS}|dot|point|plus|[0-9]+", re.I)
#: Last labels of a spoken address; without one of them, "at this dot on the map" is prose.
LAST_LABELS = set("com org net edu gov mil int info biz name io ai co app dev me tv eu uk us ca au de fr es it nl be ch at se no dk fi pl pt ru ua jp cn kr in br mx ar za nz ie".split())
LAST_LABEL = re.compile(r"[A-Za-z0-9-]+$")
# two neighbours that each match of SPELLED with something to undo has: a written part beside any other
SPELLED_PAIR = re.compile(rf"\bplus[\s-]+(?:{_WORDS}|[0-9])|\b(?:{_WORDS}|dot|point)[\s,.-]{{1,2}}(?:{_WORDS}|dot|point|[0-9])|[0-9][\s,.-]{{1,2}}(?:{_WORDS}|dot|point)\b")
WRITTEN_DOT = re.compile("dot|point", re.I)
#: A name that prose does not put before "at example.com": parts joined by a dot, plus or underscore, or letters with a number.
NAME = re.compile(r"(?:[A-Za-z][A-Za-z0-9%-]*(?:[._+][A-Za-z0-9%-]+)*[._+][A-Za-z0-9%-]{2,}|[A-Za-z]{3,}[0-9]{2,})(?![A-Za-z0-9._%+-])")
#: Hosts that stand after "at" for the sake of a mailbox.
MAIL_HOSTS = set("gmail.com googlemail.com yahoo.com hotmail.com outlook.com live.com msn.com aol.com icloud.com proton.me protonmail.com gmx.de gmx.net web.de mail.ru yandex.ru qq.com 163.com".split())
AT_HOST = re.compile(r"at(?<=\sat)\s+[a-z0-9-]++\.[a-z0-9-]")
HAS_DIGIT = re.compile("[0-9]")


def may_be_disguised(text: str) -> bool:
    """Whether a transducer may have something to undo. Each test is one that whatever the transducer changes passes as well."""
    if not text.isascii() and FOLDABLE.search(text):
        return True
    low = text.lower()
    if "dot" in low and LONE_DOT.search(low):
        return True
    if any(c in low for c in "[({<") and BRACKETED.search(low):
        return True
    if AT_HOST.search(low):
        return True
    return any(w in low for w in (*DIGIT_WORDS, "point", "dot", "plus")) and SPELLED_PAIR.search(low) is not None


class Traced:
    """A text whose characters know the source range they stand for."""

    def __init__(self, text: str, starts: list[int] | range, ends: list[int] | range):
        self.text, self.starts, self.ends = text, starts, ends

    @classmethod
    def of(cls, text: str) -> Traced:
        return cls(text, range(len(text)), range(1, len(text) + 1))

    def rewrite(self, edits: Iterable[tuple[int, int, str]]) -> Traced:
        """Edits (start, end, new text) in order; each new character stands for the whole old range."""
        text, starts, ends, at = [], [], [], 0
        for a, b, new in edits:
            text += [self.text[at:a], new]
            starts += [*self.starts[at:a], *[self.starts[a]] * len(new)]
            ends += [*self.ends[at:a], *[self.ends[b - 1]] * len(new)]
            at = b
        if not text:
            return self
        return Traced("".join([*text, self.text[at:]]), [*starts, *self.starts[at:]], [*ends, *self.ends[at:]])

    def source(self, a: int, b: int) -> tuple[int, int]:
        return self.starts[a], self.ends[b - 1]


def _folded(c: str) -> str:
    if c in INVISIBLE:
        return ""
    if c in LOOKALIKE or c in SIGNS:
        return LOOKALIKE.get(c) or SIGNS[c]
    digit = unicodedata.digit(c, None)
    return str(digit) if digit is not None else unicodedata.normalize("NFKC", c)


def fold_characters(t: Traced) -> Traced:
    return t if t.text.isascii() else t.rewrite((m.start(), m.end(), _folded(m[0])) for m in FOLDABLE.finditer(t.text))


def open_brackets(t: Traced) -> Traced:
    return t.rewrite((m.start(), m.end(), "@" if m[1].lower() in ("at", "@") else ".") for m in BRACKETED.finditer(t.text))


def spoken_addresses(t: Traced) -> Traced:
    def edits(m: re.Match) -> Iterator[tuple[int, int, str]]:
        named = NAME.match(m.string, m.start(), m.end()) is not None
        last = LAST_LABEL.search(m[0][-64:])[0].lower()
        if last not in LAST_LABELS and not (named and last.isalpha() and len(last) > 1):
            return
        at = m.start() if m.re is HALF_SPOKEN else m.end(1)
        dots = list(SPOKEN_DOT.finditer(m.string, at, m.end()))
        if m.re is SPOKEN:
            if not dots and not named and m.string[m.end(1) : m.end()].lower() not in MAIL_HOSTS:  # "meet at example.com" is prose
                return
            yield m.start(1), m.end(1), "@"
        yield from ((d.start(), d.end(), ".") for d in dots)

    for shape in (SPOKEN, HALF_SPOKEN):
        t = t.rewrite(e for m in shape.finditer(t.text) for e in edits(m))
    return t


def spelled_digits(t: Traced) -> Traced:
    def plain(m: re.Match) -> Iterator[tuple[int, int, str]]:
        parts = list(SPELLED_PART.finditer(m.string, m.start(), m.end()))
        if len(parts[0][0]) > 1 and all(p[0].isdigit() for p in parts):  # plain numbers, nothing spelled
            return
        dotted = WRITTEN_DOT.search(m[0]) is not None
        at, before = m.start(), ""
        for p in parts:
            word = p[0].lower()
            gap = m.string[at : p.start()]
            if dotted and before.isdigit() and word.isdigit() and ("." in gap or "," in gap):  # a dot as it is, or the next of a list
                at = p.start()
            yield at, p.end(), {"dot": ".", "point": ".", "plus": "+"}.get(word) or DIGIT_WORDS.get(word, word)
            at, before = p.end(), word

    return t.rewrite(e for m in SPELLED.finditer(t.text) for e in plain(m))


TRANSDUCERS = (fold_characters, open_brackets, spelled_digits, spoken_addresses)


def find_spans(text: str) -> list[tuple[int, int, int, bool]]:
    """(kind number, start, end, disguised) by kind and start; disguised ones are what normalising brings to light."""
    base = detect(text)
    out = [(*s, False) for s in base]
    if may_be_disguised(text):
        traced = Traced.of(text)
        for step in TRANSDUCERS:
            traced = step(traced)
        if traced.text != text:
            for kind, a, b in detect(traced.text):
                start, end = traced.source(a, b)
                if text[start:end] != traced.text[a:b] and not any(k == kind and x <= start and end <= y for k, x, y in base):
                    out.append((kind, start, end, True))
    return sorted(out)


def redact(text: str, spans: list[tuple[int, int, int, bool]]) -> str:
    """Each stretch that spans cover becomes the name of the first kind in it, in capitals between angle brackets."""
    out, at = [], 0
    for kind, a, b, _ in sorted(spans, key=lambda s: (s[1], -s[2])):
        if b <= at:
            continue
        if a >= at:
            out += [text[at:a], f"<{KINDS[kind].upper()}>"]
        at = b
    return "".join([*out, text[at:]])


SPANS = T.ArrayType(
    T.StructType([T.StructField("kind", T.StringType()), T.StructField("start", T.IntegerType()), T.StructField("end", T.IntegerType()), T.StructField("disguised", T.BooleanType())])
)


def personal_data(df: DataFrame, text: str = "text", redacted: bool = False, names: tuple[str, str] = ("spans", "redacted")) -> DataFrame:
    """``df`` without its text, with spans (code points, end exclusive) and, if asked, the redacted text, in columns of the given names."""
    added = T.StructType([T.StructField(names[0], SPANS), *([T.StructField(names[1], T.StringType())] if redacted else [])])

    def start() -> Callable[[list[str]], Iterable[tuple[tuple, int]]]:
        def kernel(texts: list[str]) -> Iterable[tuple[tuple, int]]:
            for x in texts:
                spans = find_spans(x)
                shown = [{"kind": KINDS[k], "start": a, "end": b, "disguised": d} for k, a, b, d in spans]
                yield ((shown, redact(x, spans)) if redacted else (shown,)), 40 * len(spans) + len(x) * redacted

        return kernel

    return map_texts(df, text, added, start)


def op6_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = personal_data(read(spark, sf_dir, "documents").select("doc_id", "text"))

    def listed(spans):
        return F.array_join(F.transform(spans, lambda s: F.concat_ws(":", s["kind"], s["start"].cast("string"), s["end"].cast("string"))), ",")

    plain = F.filter("spans", lambda s: ~s["disguised"])
    counts = [F.size(F.filter("spans", _is_plain(k))).cast("long").alias(f"n_{k}") for k in KINDS]
    return found.select("doc_id", *counts, F.sha2(listed(plain), 256).alias("base_sha256"), listed(F.col("spans")).alias("spans"))


def _is_plain(kind: str):
    return lambda s: ~s["disguised"] & (s["kind"] == kind)
