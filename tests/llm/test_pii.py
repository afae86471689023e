import hashlib
import random
import re
import time

import pytest

from subsetsum.llm.pii import KINDS, all_spans, detect, disguised, find_personal_data, luhn, mask, redact, shown

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def brute(text):
    out = [(m.start(), 0, m.end()) for m in EMAIL.finditer(text)]
    out += [(m.start(), 1, m.end()) for m in IP.finditer(text) if max(map(int, m[0].split("."))) <= 255]
    for m in CARD.finditer(text):
        d = re.sub("[^0-9]", "", m[0])
        if 14 <= len(d) <= 19 and luhn(d):
            out.append((m.start(), 2, m.end()))
    out += [(m.start(), 3, m.end()) for m in PHONE.finditer(text) if 10 <= len(re.sub("[^0-9]", "", m[0])) <= 15]
    return sorted(out)


def test_base_patterns_equal_plain_regexes():
    rng = random.Random(1)
    for _ in range(30000):
        text = "".join(rng.choice("ab.@+-% 0129()é@..") for _ in range(rng.randrange(40)))
        assert sorted(detect(text)) == brute(text), text
    for _ in range(3000):
        text = "".join(rng.choice(["4111111111111111", "1.2.3.4", "+1 (342) 555-8390", "a@b.c", " ", "-", ".", "7", "x", "+"]) for _ in range(8))
        assert sorted(detect(text)) == brute(text), text


LONG = {
    "letters": lambda n: "a" * n, "digits": lambda n: "1" * n, "dots": lambda n: "1." * (n // 2), "ats": lambda n: "a@" * (n // 2), "plus": lambda n: "+1" + " " * n,
    "open": lambda n: "(" * n, "spaced open": lambda n: "[ " * (n // 2), "blanks": lambda n: " " * n, "blanks and a far letter": lambda n: " " * n + "ж", "blanks after a far letter": lambda n: "ж" + " " * n + "[at",
    "zeros": lambda n: "0" * n + ".1.1.1 dot", "words": lambda n: "a at " * (n // 5) + "dot", "spelled": lambda n: "one dot " * (n // 8), "plus words": lambda n: "plus " * (n // 5) + "dot",
}


@pytest.mark.parametrize("kind", LONG)
def test_linear_on_long_runs(kind):
    """Eight times the text takes far less than the 64 times of a quadratic scan."""

    def seconds(n):
        text = LONG[kind](n)
        start = time.process_time()
        all_spans(text)
        return time.process_time() - start

    assert seconds(400_000) < 24 * max(seconds(50_000), 0.01)


def test_numbers_of_any_length():
    assert detect("0" * 5000 + "1.2.3.4") == [(0, 1, 5007)]
    assert detect("0.00.000.0000") == [(0, 1, 13)]
    assert detect("9" * 5000 + ".2.3.4") == []


def found(text):
    base, every = all_spans(text)
    return [(KINDS[k], text[s:e]) for s, k, e in every if (s, k, e) not in base]


def test_disguises_map_back():
    assert found("write to john dot doe at mail dot example dot com now") == [("email", "john dot doe at mail dot example dot com")]
    assert found("x jane [at] example [dot] org.") == [("email", "jane [at] example [dot] org")]
    assert found("jane(at)example.org") == [("email", "jane(at)example.org")]
    assert found("j​ane@exam​ple.org!") == [("email", "j​ane@exam​ple.org")]
    assert found("mail: pаul＠example．com") == [("email", "pаul＠example．com")]
    assert found("call plus one three four two five five five eight three nine zero ok") == [("phone", "plus one three four two five five five eight three nine zero")]
    assert found("ip 10 dot 20 dot 30 dot 40 up") == [("ip", "10 dot 20 dot 30 dot 40")]
    assert found("４１１１１１１１１１１１１１１１") == [("card", "４１１１１１１１１１１１１１１１")]
    assert found("at one dot two dot three dot four now") == [("ip", "one dot two dot three dot four")]
    assert found("call plus 1 342 555 8390 now") == [("phone", "plus 1 342 555 8390")]
    for clean in ("2 plus 3", "one dot two", "meet me at noon by the dot", "un deux trois", "one two three", "Привет мир, как дела", "at dot at dot", "la un un de"):
        assert found(clean) == [], clean


def test_base_spans_stay():
    text = "a.b@c.org and +1 (342) 555-8390 ​ then 10 dot 0 dot 0 dot 1"
    base, every = all_spans(text)
    assert set(base) <= set(every) and len(every) == len(base) + 1


def test_find_and_redact(spark):
    texts = [None, "", "a@b.co x", "a@b.co x", "é 1.2.3.4, 4111 1111 1111 1111", "jane [at] example [dot] org", "w " * 100_000]
    docs = spark.createDataFrame([(i, t, "z", len(t or "")) for i, t in enumerate(texts)], "doc_id long, text string, spans string, n_chars long")
    rows = {r.doc_id: r for r in find_personal_data(docs).collect()}
    for i, t in enumerate(texts):
        base, every = all_spans(t or "")
        assert rows[i].base_sha256 == hashlib.sha256(shown(base).encode()).hexdigest() and rows[i].spans == shown(every)
        assert [rows[i][f"n_{k}"] for k in KINDS] == [sum(b[1] == j for b in base) for j in range(4)]
    clean = {r.doc_id: r for r in redact(docs).collect()}
    assert clean[0].text is None and clean[2].text == "[EMAIL] x" and clean[5].text == "[EMAIL]" and clean[2].n_chars == 9
    assert clean[4].text == "é [IP], [CARD]" and clean[4].spans == "z"
    assert find_personal_data(docs.limit(0)).count() == 0


def test_invisible_characters_after_look_alikes():
    """Hidden characters between look-alikes go, like those between plain letters."""
    from subsetsum.llm.pii import rewrite

    wide = "".join(chr(0xFF10 + int(c)) + "\u200b" for c in "4111111111111111")
    assert rewrite(wide)[0] == "4111111111111111"
    assert rewrite("\u0430\u200bnn\u0430\u2060@ex\u0430\ufeffmple.org")[0] == "anna@example.org"
    assert all_spans(wide)[1] == [(0, 2, len(wide) - 1)] and not all_spans(wide)[0]
