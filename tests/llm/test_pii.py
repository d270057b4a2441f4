"""Personal data: base spans against the plain patterns, disguises, offsets, linear time."""

import random
import re
import time

from eventstates.llm import pii

PLAIN = [
    re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    re.compile(r"[0-9]([\x20-]?[0-9])+"),
    re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
]


def plain(text):
    out = []
    for k, pattern in enumerate(PLAIN):
        for m in pattern.finditer(text):
            digits = re.sub("[^0-9]", "", m[0])
            good = (
                True,
                k != 1 or all(int(p) <= 255 for p in m[0].split(".")),
                k != 2 or (13 <= len(digits) <= 19 and sum(int(c) if i % 2 == 0 else sum(map(int, str(2 * int(c)))) for i, c in enumerate(digits[::-1])) % 10 == 0),
                k != 3 or 9 <= len(digits) <= 15,
            )[k]
            if good:
                out.append((k, m.start(), m.end()))
    return out


def test_base_spans_equal_the_plain_patterns():
    random.seed(3)
    for _ in range(20000):
        text = "".join(random.choice("0123456789.@+- ()aZ_%é\n25") for _ in range(random.randint(0, 40)))
        assert pii.detect(text) == plain(text), text


def test_disguises_are_found_at_their_source_offsets():
    for text, kind in [
        ("write to jane.doe [at] mail (dot) example (dot) org now", "email"),
        ("write to jane at example dot com now", "email"),
        ("ask jаne@exаmple.com today", "email"),
        ("call plus one five five five two three four five six seven eight now", "phone"),
        ("host one nine two dot one six eight dot zero dot one up", "ip"),
        ("card ４１１１ １１１１ １１１１ １１１１ end", "card"),
    ]:
        added = [s for s in pii.find_spans(text) if s[3]]
        assert [pii.KINDS[s[0]] for s in added] == [kind], text
        head, tail = text.split(" ")[0], text.split(" ")[-1]
        inside = text[added[0][1] : added[0][2]]
        assert head not in inside and tail not in inside
        assert f"<{kind.upper()}>" in pii.redact(text, pii.find_spans(text))


def test_disguises_of_figures_and_words_mixed():
    for text, kind, want in [
        ("host 192 dot 168 dot 1 dot 10 up", "ip", ["192 dot 168 dot 1 dot 10"]),
        ("host 10 dot 0 dot 0 dot 1 up", "ip", ["10 dot 0 dot 0 dot 1"]),
        ("host 192.168 dot 1 dot 10 up", "ip", ["192.168 dot 1 dot 10"]),
        ("host 192 dot one six eight dot 1 dot 10 up", "ip", ["192 dot one six eight dot 1 dot 10"]),
        ("host 10 point 0 point 0 point 1 up", "ip", ["10 point 0 point 0 point 1"]),
        ("hosts 10 dot 0 dot 0 dot 1, 10 dot 0 dot 0 dot 2 up", "ip", ["10 dot 0 dot 0 dot 1", "10 dot 0 dot 0 dot 2"]),
        ("at 10, one nine two dot one six eight dot zero dot one up", "ip", ["one nine two dot one six eight dot zero dot one"]),
        ("call +1 555 zero 123 4567 now", "phone", ["+1 555 zero 123 4567"]),
        ("write to jane.doe at example.com now", "email", ["jane.doe at example.com"]),
        ("write to j_doe at mail.example.museum now", "email", ["j_doe at mail.example.museum"]),
        ("write to jane at gmail.com now", "email", ["jane at gmail.com"]),
        ("write to jane.doe at example dot tech now", "email", ["jane.doe at example dot tech"]),
        ("write to jane.doe@example dot tech now", "email", ["jane.doe@example dot tech"]),
    ]:
        spans = [s for s in pii.find_spans(text) if s[3]]
        assert [(pii.KINDS[s[0]], text[s[1] : s[2]]) for s in spans] == [(kind, w) for w in want], text
        assert not any(w in pii.redact(text, pii.find_spans(text)) for w in want)


def test_prose_with_numbers_and_hosts_is_left_alone():
    for text in ["in 2019, 2020, 2021, 2022 and one two", "sign-up at example.com", "e.g. at example.com", "one of 12 at 10 point", "the U.S. at un.org"]:
        assert pii.find_spans(text) == [], text


def test_prose_is_left_alone():
    for text in ["look at this dot on the map", "one two three go", "meet at example.com", "Всё хорошо, привет", "zero one", "come at noon dot please", "at a dot"]:
        assert pii.find_spans(text) == []


def test_long_runs_take_linear_time():
    began = time.time()
    for text in ("a" * 300_000, "1" * 300_000, "a." * 150_000, "1." * 150_000, "+1" * 150_000, "one " * 80_000, "x at " * 60_000, "( " * 150_000, "a@" * 100_000, " " * 300_000 + "dot", "a dot" + " " * 300_000, "x at " + " " * 300_000 + "y dot" + " " * 300_000, "plus " * 60_000, "\n \t" * 100_000):
        pii.find_spans(text)
    assert time.time() - began < 20


def test_phones_and_cards_with_few_spelled_digits():
    for text, kind, want in [
        ("call plus 1 4 1 5 5 5 5 1 2 1 2 now", "phone", "plus 1 4 1 5 5 5 5 1 2 1 2"),
        ("call plus 1 415 555 1212 now", "phone", "plus 1 415 555 1212"),
        ("card 4 1 1 1 1 1 1 1 1 1 1 1 1 1 1 one now", "card", "4 1 1 1 1 1 1 1 1 1 1 1 1 1 1 one"),
        ("host 1-dot-1-dot-1-dot-1 up", "ip", "1-dot-1-dot-1-dot-1"),
    ]:
        assert [(pii.KINDS[s[0]], text[s[1] : s[2]]) for s in pii.find_spans(text) if s[3]] == [(kind, want)], text


WORDS = "zero one two three four five six seven eight nine".split()


def disguised(rng, kind):
    """An identifier as it would stand in a text, and a disguise of it."""
    digit = lambda d: rng.choice([d, WORDS[int(d)]])
    if kind == "email":
        name, host = "".join(rng.choice("abceopsxy") for _ in range(6)) + rng.choice([".", "_"]) + "".join(rng.choice("aceop") for _ in range(4)), "mail" + str(rng.randrange(10, 99))
        return rng.choice(
            [
                f"{name} at {host} dot example dot com", f"{name}[at]{host}.example.com", f"{name} (at) {host} (dot) example (dot) com", f"{name}@{host} dot example dot com",
                f"{name} AT {host} DOT example DOT com", f"{name}\u200b@{host}.example.com", f"{name}＠{host}．example．com",
                "".join(lookalike(rng, c) for c in name) + f"@{host}.example.com",
            ]
        )
    if kind == "ip":
        parts = [str(rng.randrange(256)) for _ in range(4)]
        return rng.choice([" dot ".join(parts), " point ".join(parts), " dot ".join(" ".join(WORDS[int(d)] for d in p) for p in parts), "．".join(parts), ".".join(chr(0xFF10 + int(parts[0][0])) + p[1:] if k == 0 else p for k, p in enumerate(parts))])
    if kind == "phone":
        figures = [str(rng.randrange(10)) for _ in range(10)]
        spelled = [digit(d) for d in figures]
        spelled[0] = WORDS[int(figures[0])]
        return rng.choice(["plus one " + " ".join(spelled), "+" + " ".join(chr(0xFF10 + int(d)) for d in figures), "plus 1 " + " ".join(figures)])
    body = [str(rng.randrange(10)) for _ in range(15)]
    last = next(str(c) for c in range(10) if pii.luhn("".join(body) + str(c)))
    figures = [*body, last]
    return rng.choice([" ".join(WORDS[int(d)] for d in figures), "".join(chr(0xFF10 + int(d)) for d in figures), " ".join([*figures[:-1], WORDS[int(last)]])])


def lookalike(rng, c):
    alike = [x for x, plain in pii.LOOKALIKE.items() if plain == c]
    return rng.choice(alike) if alike and rng.random() < 0.7 else c


def test_disguises_by_the_hundred():
    rng, found, total = random.Random(11), 0, 0
    for k in range(800):
        kind = pii.KINDS[k % 4]
        hidden = disguised(rng, kind)
        head = "ünï words before: "
        text = f"{head}{hidden} , words after"
        spans = [s for s in pii.find_spans(text) if pii.KINDS[s[0]] == kind]
        total += 1
        found += any(s[1] == len(head) and text[s[1] : s[2]] == hidden for s in spans)
    assert found >= 0.99 * total, (found, total)


def test_gate_lets_through_all_that_transducers_change():
    rng = random.Random(5)
    pieces = ["one", "two", "dot", "point", "plus", "at", "4", "12", "555", "a.b", "x", "com", "(at)", "[dot]", " ", "  ", ", ", "-", "@", ".", "а", "１", "word"]
    for _ in range(20_000):
        text = "".join(rng.choice(pieces) + rng.choice(["", " ", " "]) for _ in range(rng.randint(1, 14)))
        if not pii.may_be_disguised(text):
            traced = pii.Traced.of(text)
            for step in pii.TRANSDUCERS:
                traced = step(traced)
            assert pii.detect(traced.text) == pii.detect(text), text
