import hashlib
import random
import re

from pathplan.llm import pii

BASE = [
    re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+"),
    re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)"),
    re.compile(r"[0-9]([\x20-]?[0-9])+"),
    re.compile(r"\+[0-9][\x20().0-9-]+[0-9]"),
]


def brute(text):
    found = []
    for kind, pattern in enumerate(BASE):
        for m in pattern.finditer(text):
            digits = re.sub("[^0-9]", "", m.group())
            if kind == 1 and any(int(p) > 255 for p in m.group().split(".")):
                continue
            if kind == 2:
                total = sum(d if i % 2 == 0 else sum(divmod(2 * d, 10)) for i, d in enumerate(map(int, digits[::-1])))
                if not 13 <= len(digits) <= 19 or total % 10:
                    continue
            if kind == 3 and not 9 <= len(digits) <= 15:
                continue
            found.append((kind, m.start(), m.end()))
    return found


def test_plain_spans_are_those_of_the_patterns(spark, sf_dir):
    rng = random.Random(2)
    parts = ["a", "b.", "@", "@x.de", ".", "..", "1", "25", "255", "256", ".1", " ", "-", "+", "+49", "(", ")", "4111 1111 1111 1111", "4111111111111111", "0", "é", "\n", "000255", "1.2.3.4"]
    batch = ["".join(rng.choice(parts) for _ in range(rng.randint(1, 40))) for _ in range(6000)]
    batch += [r.text or "" for r in spark.read.parquet(f"{sf_dir}/documents.parquet").select("text").collect()]
    for text in batch:
        assert pii.plain_spans(text) == brute(text), text


def test_long_runs_take_linear_time():
    for text in ("1" * 300_000, "1." * 100_000, "a" * 300_000 + " @", "@a." * 60_000, "+1" * 60_000, "[" * 100_000, "one " * 50_000, " dot " * 50_000):
        pii.find_spans(text)


HIDDEN = {
    "write to john [at] example [dot] com now": ("email", "john [at] example [dot] com"),
    "write to john at example dot co dot uk now": ("email", "john at example dot co dot uk"),
    "mail jоhn@exаmple.com today": ("email", "jоhn@exаmple.com"),
    "mail john@exam​ple.com today": ("email", "john@exam​ple.com"),
    "mail john＠example．com today": ("email", "john＠example．com"),
    "host one nine two dot one six eight dot zero dot one is up": ("ip", "one nine two dot one six eight dot zero dot one"),
    "card four one one one one one one one one one one one one one one one ok": ("card", "four one one one one one one one one one one one one one one one"),
    "call plus one five five five two three four five six seven eight now": ("phone", "plus one five five five two three four five six seven eight"),
    "card ４１１１ １１１１ １１１１ １１１１ ok": ("card", "４１１１ １１１１ １１１１ １１１１"),
}


def test_disguises():
    for text, (kind, part) in HIDDEN.items():
        plain, spans = pii.find_spans(text)
        assert (pii.KINDS.index(kind), text.index(part), text.index(part) + len(part)) in spans, (text, spans)
        assert f"[{kind.upper()}]" in pii.redact_text(text) and part not in pii.redact_text(text)


def test_clean_texts_stay():
    for text in ("look at the dot on the map", "one two three", "deux trois quatre cinq mots", "Привет, мир", "at dot com", "f(x) = a[at] + 1", "1.2.3", "a at b"):
        assert pii.redact_text(text) == text


def test_query_and_redaction(spark):
    rows = [(1, "a@b.cc and +1 (555) 555-1234", "c", 1), (None, None, None, None), (2, "", "c", 1), (2, "x [at] y [dot] com", "c", 1), (2, "x [at] y [dot] com", "c", 1)]
    docs = spark.createDataFrame(rows, "doc_id long, text string, spans string, base int")
    got = sorted(pii.digest(pii.find_pii(docs)).collect(), key=lambda r: (r.doc_id or 0, r.spans))
    assert [(r.doc_id, r.n_email, r.n_ip, r.n_card, r.n_phone, r.spans) for r in got] == [(None, 0, 0, 0, 0, ""), (1, 1, 0, 0, 1, "email:0:6,phone:11:28"), (2, 0, 0, 0, 0, ""), (2, 0, 0, 0, 0, "email:0:18"), (2, 0, 0, 0, 0, "email:0:18")]
    assert got[1].base_sha256 == hashlib.sha256(b"email:0:6,phone:11:28").hexdigest() and got[0].base_sha256 == hashlib.sha256(b"").hexdigest()
    clean = pii.redact(docs)
    assert clean.schema == docs.schema
    assert sorted(str(r.text) for r in clean.collect()) == ["", "None", "[EMAIL]", "[EMAIL]", "[EMAIL] and [PHONE]"]
    assert pii.find_pii(docs.limit(0)).count() == 0


def test_quick_test_for_spelled_digits_misses_none():
    rng = random.Random(7)
    parts = ["one", "Two", "un", "neun", "3", "44", "dot", "plus", " ", "-", ", ", " dot ", "x", ".", ")"]
    for _ in range(30_000):
        text = "".join(rng.choice(parts) + rng.choice(["", " "]) for _ in range(rng.randint(4, 14)))
        if pii.SPELLED.search(text):
            assert pii._may_spell(text.lower()), text


SPOKEN_MAIL = {
    "ask anna at mail dot se now": "anna at mail dot se",
    "ask anna at mail dot xyz, please": "anna at mail dot xyz",
    "ask anna at mail dot ai.": "anna at mail dot ai",
    "frag anna at mail punkt berlin bitte": "anna at mail punkt berlin",
    "ask anna@mail dot se": "anna@mail dot se",
    "escribe a anna arroba correo punto es hoy": "anna arroba correo punto es",
    "pour anna arobase courriel point fr merci": "anna arobase courriel point fr",
    "anna at courriel point fr": "anna at courriel point fr",
    "anna klammeraffe post punkt firma punkt de": "anna klammeraffe post punkt firma punkt de",
    "anna [arobase] courriel (point) fr": "anna [arobase] courriel (point) fr",
    "anna at mail dot se dot and more": "anna at mail dot se",
    "anna@mail punto empresa punto com": "anna@mail punto empresa punto com",
    "anna at mail dot museum": "anna at mail dot museum",
}


def test_spoken_addresses_of_any_ending():
    for text, part in SPOKEN_MAIL.items():
        assert (0, text.index(part), text.index(part) + len(part)) in pii.find_spans(text)[1], (text, pii.find_spans(text))


def test_points_that_are_no_dots():
    for text in (
        "they stopped at this point in time", "water boils at boiling point in a pot", "we met at one point on the way", "look at every dot matrix printer", "he looked at polka dot curtains", "they stood at meeting point two",
        "bis jetzt at punkt", "una arroba de trigo punto final", "il est venu au point de rencontre", "look at dot and dash", "stare at paper dot the", "arrive at gate point be quick",
    ):
        assert pii.redact_text(text) == text, text
    assert pii.redact_text("mail a@b.com point taken") == "mail [EMAIL] point taken"


def test_long_spoken_runs_take_linear_time():
    for text in ("a at b" + " dot the" * 50_000, "x at " * 50_000, "a at b dot c " * 30_000, "@b dot " * 30_000, " arroba punto" * 30_000, "a.b" * 100_000 + " at x point "):
        pii.find_spans(text)
