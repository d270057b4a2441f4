"""Short-circuit cascade of quality rules, in DataFrame functions only.

Every rule is a rejection test over a few measures of the whole text. On a sample the cascade estimates
what each rule costs and how much it rejects of what the rules before it leave, then evaluates the rules
by rejection per cost: a text that one rule has rejected never reaches the measures of the later ones.
The order changes the work, never the verdict, which is the conjunction of all rules. Costs are fixed
units per character, word and line, so reruns on the same rows choose the same order.

Edge cases: a null text counts as empty and has no words, so the base rule rejects it; very long texts are
measured whole; repeated rows are judged alike; ties of rejection per cost fall to the cheaper rule, then to
the one given first; an empty table gives no rows and keeps the given order; other columns pass through,
except that one with the name of an added column is replaced.
"""

from __future__ import annotations

from collections.abc import Callable, Sequence
from dataclasses import dataclass
from math import ceil

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F
from pyspark.sql import types as T

from .common import WHITE, WORD_GAP, bound, free_name, read, whole_text

WINDOW = 8
SYMBOLS = "#*$%&|<>"
MIN_WORDS = 20
MAX_REPEAT_PERCENT = 30


def word_count(text: Column) -> Column:
    return F.size(F.array_remove(F.split(text, WORD_GAP), "")).cast("long")


def without(text: Column, chars: str) -> Column:
    """``text`` without these characters; a plain scan per character beats a table look-up for each of the text's."""
    for c in chars:
        text = F.replace(text, F.lit(c), F.lit(""))
    return text


def word_chars(text: Column) -> Column:
    return F.length(without(text, WHITE)).cast("long")


def lines_of(text: Column) -> Column:
    """Lines with a word."""
    return F.filter(F.split(text, "\n"), lambda x: x.rlike(r"[^\x20\x09-\x0D]"))


def duplicate_lines(text: Column) -> Column:
    """Lines with a word that equal an earlier line of the text."""
    return bound(lines_of(text), lambda x: (F.size(x) - F.size(F.array_distinct(x))).cast("long"))


def matched_chars(others: str) -> Callable[[Column], Column]:
    """Characters left when those of the pattern are taken out."""
    return lambda text: F.length(F.regexp_replace(text, others, "")).cast("long")


def listed_chars(chars: str) -> Callable[[Column], Column]:
    return lambda text: (F.length(text) - F.length(without(text, chars))).cast("long")


def repeated_words(text: Column, window: int = WINDOW) -> Column:
    """Words inside windows whose word sequence occurs twice or more in the text, first ones included.

    Window hashes are folded from word hashes; only a text in which some hash repeats goes on to sort
    them, and neighbours with equal hashes are compared word by word, so that a collision counts nothing.
    """
    if window & (window - 1):
        raise ValueError("the window must be a power of two words")

    def paired(step: int) -> Callable[[Column], Column]:
        def of_hashes(h: Column) -> Column:
            left = F.greatest(F.size(h) - step, F.lit(0))
            return F.zip_with(F.slice(h, F.lit(1), left), F.slice(h, F.lit(step + 1), left), lambda a, b: F.xxhash64(a, b))

        return of_hashes

    def folded(hashes: Column) -> Column:
        for step in (2**k for k in range(window.bit_length() - 1)):
            hashes = bound(hashes, paired(step))
        return hashes

    def same(words: Column, i: Column, j: Column) -> Column:
        out = F.lit(True)
        for k in range(window):
            out = out & (F.get(words, i + k) == F.get(words, j + k))
        return out

    def covered(starts: Column) -> Column:
        """Words under the sorted starts: each start adds up to the next one, the last a whole window."""
        gaps = F.zip_with(
            F.slice(starts, F.lit(1), F.size(starts) - 1), F.slice(starts, F.lit(2), F.size(starts) - 1), lambda a, b: F.least(b - a, F.lit(window))
        )
        return F.when(F.size(starts) == 0, F.lit(0)).otherwise(F.aggregate(gaps, F.lit(window), lambda s, g: s + g))

    def repeats(words: Column, hashes: Column) -> Column:
        placed = F.sort_array(F.transform(hashes, lambda h, i: F.struct(h.alias("h"), i.alias("i"))))

        def starts(s: Column) -> Column:
            later = F.zip_with(
                F.slice(s, F.lit(1), F.size(s) - 1),
                F.slice(s, F.lit(2), F.size(s) - 1),
                lambda a, b: F.when(a["h"] == b["h"], F.when(same(words, a["i"], b["i"]), F.array(a["i"], b["i"]))),
            )
            return F.sort_array(F.array_distinct(F.flatten(F.filter(later, lambda x: x.isNotNull()))))

        return bound(bound(placed, starts), covered)

    def of(words: Column) -> Column:
        return bound(
            folded(F.transform(words, lambda w: F.xxhash64(w))),
            lambda h: F.when(F.size(F.array_distinct(h)) == F.size(h), F.lit(0)).otherwise(repeats(words, h)),
        )

    found = bound(F.array_remove(F.split(text, WORD_GAP), ""), lambda w: F.when(F.size(w) < window, F.lit(0)).otherwise(of(w)))
    return found.cast("long")


@dataclass(frozen=True)
class Measure:
    """A whole number taken from a text, with its work in units per character, word and line."""

    of: Callable[[Column], Column]
    per_char: float
    per_word: float = 0.0
    per_line: float = 0.0

    def work(self, chars: float, words: float, lines: float) -> float:
        return self.per_char * chars + self.per_word * words + self.per_line * lines


#: Measures by name, those of the base rules first. One unit is about a nanosecond on one core.
MEASURES: dict[str, Measure] = {
    "n_words": Measure(word_count, 4, 30),
    "word_chars": Measure(word_chars, 10),
    "n_symbols": Measure(listed_chars(SYMBOLS), 9),
    "n_dup_lines": Measure(duplicate_lines, 4, 0, 300),
    "n_repeat_words": Measure(repeated_words, 4, 1500),
    "n_lines": Measure(lambda text: F.size(lines_of(text)).cast("long"), 4, 0, 150),
    "n_capitals": Measure(matched_chars(r"[^\p{Lu}]+"), 8),
    "n_shouts": Measure(listed_chars("!?"), 3),
    "n_digits": Measure(listed_chars("0123456789"), 10),
}
BASE_MEASURES = ("n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words")


@dataclass(frozen=True)
class Rule:
    """``rejects`` gets a function from measure name to column and gives a boolean column."""

    name: str
    rejects: Callable[[Callable[[str], Column]], Column]

    def measures(self) -> list[str]:
        asked: dict[str, None] = {}

        def note(name: str) -> Column:
            asked[name] = None
            return F.lit(0)

        self.rejects(note)
        return list(asked)


#: The first two are the base rules; the others are the method's own. Whole numbers only, so every engine agrees.
RULES = (
    Rule("too_few_words", lambda m: m("n_words") < MIN_WORDS),
    Rule("repeated_windows", lambda m: 100 * m("n_repeat_words") > MAX_REPEAT_PERCENT * m("n_words")),
    Rule("symbols", lambda m: 10 * m("n_symbols") > 3 * m("n_words")),
    Rule("shouts", lambda m: 10 * m("n_shouts") > 3 * m("n_words")),
    Rule("capitals", lambda m: 2 * m("n_capitals") > m("word_chars")),
    Rule("digits", lambda m: 2 * m("n_digits") > m("word_chars")),
    Rule("duplicate_lines", lambda m: 2 * m("n_dup_lines") > m("n_lines")),
)
BASE_RULES = ("too_few_words", "repeated_windows")


@dataclass(frozen=True)
class Profile:
    """Sampled rows by the set of rules that reject them: rows, characters, words and lines of each set."""

    rows: dict[frozenset[str], tuple[int, int, int, int]]


@dataclass(frozen=True)
class RuleEstimate:
    """Work per text and share of texts rejected, of the texts that the rules before it leave."""

    name: str
    cost: float
    selectivity: float

    @property
    def benefit(self) -> float:
        return self.selectivity / max(self.cost, 1e-9)


def profile_rules(df: DataFrame, rules: Sequence[Rule] = RULES, text: str = "text", sample_rows: int = 5_000) -> Profile:
    """Judge some ``sample_rows`` rows of the whole table by all rules, in one pass that moves counts only.

    A row is in the sample by a hash of its columns, at a rate that follows from the number of rows.
    """
    every = max(1, ceil(df.count() / sample_rows))
    hashed = [f.name for f in df.schema.fields if not _has_map(f.dataType)]
    drawn = df.filter(F.pmod(F.xxhash64(*hashed), F.lit(every)) == 0).select(whole_text(text).alias("t"))
    taken = {name: MEASURES[name].of(F.col("t")) for name in dict.fromkeys(m for r in rules for m in r.measures())}
    size = {"c": F.length("t"), "w": word_count(F.col("t")), "l": F.size(F.split("t", "\n"))}
    wide = drawn.select(*[c.cast("long").alias(n) for n, c in size.items()], *[c.alias(f"m_{n}") for n, c in taken.items()])
    hits = F.concat(*[F.when(r.rejects(lambda n: F.col(f"m_{n}")), "1").otherwise("0") for r in rules]) if rules else F.lit("")
    rows = wide.groupBy(hits.alias("hits")).agg(F.count("*").alias("n"), F.sum("c").alias("c"), F.sum("w").alias("w"), F.sum("l").alias("l")).collect()
    return Profile({frozenset(rule.name for rule, hit in zip(rules, r["hits"], strict=True) if hit == "1"): (r["n"], r["c"], r["w"], r["l"]) for r in rows})


def _has_map(kind: T.DataType) -> bool:
    if isinstance(kind, T.StructType):
        return any(_has_map(f.dataType) for f in kind.fields)
    if isinstance(kind, T.ArrayType):
        return _has_map(kind.elementType)
    return isinstance(kind, (T.MapType, T.VariantType))


def order_rules(profile: Profile, rules: Sequence[Rule] = RULES, free: Sequence[str] = ()) -> list[tuple[Rule, RuleEstimate]]:
    """Rule after rule, the one that rejects most of what is left per unit of work; measures taken before cost nothing."""
    left, have, out = dict(profile.rows), set(free), []
    waiting = list(rules)
    while waiting:
        totals = [sum(x) for x in zip(*left.values(), strict=True)] or [0, 0, 0, 0]
        rows = max(1, totals[0])
        estimates = []
        for rule in waiting:
            new = [m for m in rule.measures() if m not in have]
            cost = sum(MEASURES[m].work(*(x / rows for x in totals[1:])) for m in new)
            estimates.append(RuleEstimate(rule.name, cost, sum(x[0] for hits, x in left.items() if rule.name in hits) / rows))
        k = min(range(len(waiting)), key=lambda i: (-estimates[i].benefit, estimates[i].cost, i))
        rule = waiting.pop(k)
        out.append((rule, estimates[k]))
        have.update(rule.measures())
        left = {hits: x for hits, x in left.items() if rule.name not in hits}
    return out


def quality_cascade(
    df: DataFrame, rules: Sequence[Rule] = RULES, text: str = "text", order: Sequence[Rule] | None = None, measures: Sequence[str] = (), added: str = "rejected_by"
) -> DataFrame:
    """``df`` with the column ``added`` (name of the first rule that rejects, null where none does) and the asked measures.

    Measures that are asked for are computed for each row and shared with the rules; all others only run where
    no earlier rule of the cascade has rejected the text.
    """
    order = order or [rule for rule, _ in order_rules(profile_rules(df, rules, text), rules, measures)]
    wide = df.withColumns({name: MEASURES[name].of(whole_text(text)) for name in measures}) if measures else df
    return wide.withColumn(added, _verdict(list(order), whole_text(text), {name: F.col(name) for name in measures}))


def _verdict(order: list[Rule], text: Column, have: dict[str, Column]) -> Column:
    """The first rule that rejects. A measure is taken once, just before the first rule that needs it."""
    if not order:
        return F.lit(None).cast("string")
    rule, rest = order[0], order[1:]
    missing = [name for name in rule.measures() if name not in have]

    def judged(known: dict[str, Column]) -> Column:
        return F.when(rule.rejects(known.__getitem__), F.lit(rule.name)).otherwise(_verdict(rest, text, known))

    if not missing:
        return judged(have)
    taken = F.struct(*[MEASURES[name].of(text).alias(name) for name in missing])
    return bound(taken, lambda s: judged(have | {name: s[name] for name in missing}))


def accepted(df: DataFrame, rules: Sequence[Rule] = RULES, text: str = "text") -> DataFrame:
    """The rows of ``df`` that no rule rejects, with the columns they had."""
    mine = free_name(df, "rejected_by")
    return quality_cascade(df, rules, text, added=mine).filter(F.col(mine).isNull()).drop(mine)


def op5_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The base measures are asked for every row; the others are taken only where the base rules and ``symbols`` let a text pass."""
    docs = read(spark, sf_dir, "documents").select("doc_id", "text")
    judged = quality_cascade(docs, measures=BASE_MEASURES)
    base = [r.rejects(F.col) for r in RULES if r.name in BASE_RULES]
    return judged.select("doc_id", *BASE_MEASURES, (base[0] | base[1]).alias("base_failed"), F.col("rejected_by").isNull().alias("kept"))


OP5_SQL = r"""
WITH d AS (
  SELECT row_number() OVER () AS rid, doc_id, coalesce(text, '') AS text FROM documents
), w AS (
  SELECT rid, doc_id, text, list_filter(regexp_split_to_array(text, '[\x20\x09-\x0D]+'), lambda x: x <> '') AS ws,
         list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) AS ls
  FROM d
), g AS (
  SELECT rid, unnest(generate_series(1, len(ws) - 7)) AS p, ws FROM w WHERE len(ws) >= 8
), h AS (
  SELECT rid, p, array_to_string(list_slice(ws, p, p + 7), ' ') AS s FROM g
), r AS (
  SELECT rid, p, count(*) OVER (PARTITION BY rid, s) AS c FROM h
), q AS (
  SELECT rid, p, lead(p) OVER (PARTITION BY rid ORDER BY p) AS nxt FROM r WHERE c > 1
), n AS (
  SELECT rid, sum(least(coalesce(nxt - p, 8), 8)) AS n FROM q GROUP BY rid
), m AS (
  SELECT doc_id, CAST(len(ws) AS BIGINT) AS n_words,
         CAST(length(regexp_replace(text, '[\x20\x09-\x0D]+', '', 'g')) AS BIGINT) AS word_chars,
         CAST(length(text) - length(regexp_replace(text, '[#*$%&|<>]', '', 'g')) AS BIGINT) AS n_symbols,
         CAST(len(ls) - len(list_distinct(ls)) AS BIGINT) AS n_dup_lines, len(ls) AS n_lines,
         length(regexp_replace(text, '[^\p{Lu}]+', '', 'g')) AS n_capitals,
         length(regexp_replace(text, '[^!?]+', '', 'g')) AS n_shouts, length(regexp_replace(text, '[^0-9]+', '', 'g')) AS n_digits,
         CAST(coalesce(n.n, 0) AS BIGINT) AS n_repeat_words
  FROM w LEFT JOIN n USING (rid)
)
SELECT doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, n_words < 20 OR 100 * n_repeat_words > 30 * n_words AS base_failed,
       NOT (n_words < 20 OR 100 * n_repeat_words > 30 * n_words OR 10 * n_symbols > 3 * n_words OR 10 * n_shouts > 3 * n_words
            OR 2 * n_capitals > word_chars OR 2 * n_digits > word_chars OR 2 * n_dup_lines > n_lines) AS kept
FROM m
"""
