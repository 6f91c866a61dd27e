import random
import re

from boundsketch.llm import pii


def brute(t):
    digits = lambda m: re.sub("[^0-9]", "", m[0])
    return {
        "email": [m.span() for m in re.finditer(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", t)],
        "ip": [m.span() for m in re.finditer(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", t) if all(int(p) <= 255 for p in m[0].split("."))],
        "card": [m.span() for m in re.finditer(r"[0-9]([\x20-]?[0-9])+", t) if 13 <= len(digits(m)) <= 19 and pii.luhn(digits(m))],
        "phone": [m.span() for m in re.finditer(r"\+[0-9][\x20().0-9-]+[0-9]", t) if 9 <= len(digits(m)) <= 15],
    }


def test_plain_spans_agree_with_the_patterns():
    r = random.Random(3)
    parts = [*"ab.@-+% ()19", "@a.b", "1.2.3.4", "+49 ", "4111 1111 1111 1111", "25", "foo@bar.com"]
    for _ in range(20_000):
        t = "".join(r.choice(parts) for _ in range(r.randint(0, 25)))
        assert pii.find_plain(t) == brute(t), t


CASES = {
    "write john [at] example [dot] com": "john [at] example [dot] com",
    "john dot doe at example dot com now": "john dot doe at example dot com",
    "x mаil@exаmple.com": "mаil@exаmple.com",
    "plus four nine one five one two three four five six seven call": "plus four nine one five one two three four five six seven",
    "tel +4９ １５１ 2345678.": "+4９ １５１ 2345678",
    "card 4111 11l1 1111 1111": "4111 11l1 1111 1111",
    "joe (at) foo.org": "joe (at) foo.org",
}


def test_disguises_map_back_to_source_characters():
    for text, want in CASES.items():
        _, found = pii.find_all(text)
        assert [text[a:b] for v in found.values() for a, b in v] == [want], text


def test_prose_is_left_alone():
    for text in ("we met at noon at the dot of one", "one two three four five six", "ein Haus, zwei Türen", "élève à l'école – 12 ans"):
        plain, found = pii.find_all(text)
        assert not any(plain.values()) and not found, text


def test_long_texts_stay_linear():
    for text in ("a" * 300_000, "1" * 300_000, "+1" * 100_000, "1." * 100_000, "@" * 100_000):
        pii.find_all(text)


def test_frame(spark):
    rows = [(1, "a@b.co", "s"), (2, None, "s"), (3, "", "s"), (1, "a@b.co", "s"), (None, "+49 151 2345678", "s")]
    df = spark.createDataFrame(rows, "doc_id long, text string, spans string")
    got = pii.scan_pii(df).collect()
    assert sorted((r["spans"]) for r in got) == ["", "", "email:0:6", "email:0:6", "phone:0:15"]
    assert pii.scan_pii(df.limit(0)).count() == 0


def test_spoken_addresses_with_plain_dots_and_any_top_domain():
    cases = {
        "ask jane.doe at example.com today": "jane.doe at example.com",
        "jane dot doe at example.com": "jane dot doe at example.com",
        "or jane at example dot xyz now": "jane at example dot xyz",
        "joe_b at mail dot example dot online": "joe_b at mail dot example dot online",
        "contact support at example.tech": "support at example.tech",
        "jane.doe at example.com. Then": "jane.doe at example.com",
    }
    for text, want in cases.items():
        _, found = pii.find_all(text)
        assert [text[a:b] for v in found.values() for a, b in v] == [want], text
    for text in ("it is available at example.com", "email us at example.com", "look at github.com", "e.g. at example.org", "version 3.8 at python.org", "look at the view dot of"):
        plain, found = pii.find_all(text)
        assert not any(plain.values()) and not found, text
    for text in ("a at " * 50_000, "a.b at c." * 30_000, "a dot " * 50_000):
        pii.find_all(text)


def test_a_million_characters_of_any_kind_stay_linear():
    """Blanks, brackets, chains of dot-words and at words: each within seconds, where rescanning took hours."""
    import time

    texts = [" " * 10**6, ("[" + " " * 50) * 20_000, "a dot " * 170_000, "a dot b at " * 90_000, "at dot " * 140_000, "x @ " * 250_000, "x at a dot " + "dot at " * 140_000, "one " * 250_000, ("one" + " " * 1000) * 1000, "a1" * 250_000 + "- at b.com", "( at ) " * 140_000, "at " * 300_000]
    for text in texts:
        began = time.process_time()
        pii.find_all(text)
        assert time.process_time() - began < 10, text[:20]


def test_clashing_columns(spark):
    df = spark.createDataFrame([(1, "a@b.co", "s", 1, "f", 2)], "doc_id long, text string, spans string, n_email int, found string, __body int")
    assert pii.scan_pii(df).first()["spans"] == "email:0:6"
