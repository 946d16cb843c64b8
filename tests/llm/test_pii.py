import hashlib
import re

import pytest
from hypothesis import given, settings
from hypothesis import strategies as st

from coaccess.llm import pii

EMAIL = re.compile(r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+")
IP = re.compile(r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)")
CARD = re.compile(r"[0-9]([\x20-]?[0-9])+")
PHONE = re.compile(r"\+[0-9][\x20().0-9-]+[0-9]")


def brute(text):
    out = {"email": [m.span() for m in EMAIL.finditer(text)]}
    out["ip"] = [m.span() for m in IP.finditer(text) if all(int(p) <= 255 for p in m[0].split("."))]
    digits = lambda s: [int(c) for c in s if c in "0123456789"]
    ok = lambda d: sum(x if i % 2 == 0 else sum(divmod(2 * x, 10)) for i, x in enumerate(reversed(d))) % 10 == 0
    out["card"] = [m.span() for m in CARD.finditer(text) if 13 <= len(digits(m[0])) <= 19 and ok(digits(m[0]))]
    out["phone"] = [m.span() for m in PHONE.finditer(text) if 9 <= len(digits(m[0])) <= 15]
    return out


@settings(max_examples=400, deadline=None)
@given(st.text(alphabet="ab.@-+%0123 ()é\n", max_size=60))
def test_base_spans_equal_plain_patterns(text):
    assert pii.base_spans(text) == brute(text)


@settings(max_examples=200, deadline=None)
@given(st.text(alphabet="0123456789 -.", max_size=80))
def test_number_spans_equal_plain_patterns(text):
    assert pii.base_spans(text) == brute(text)


@pytest.mark.parametrize(
    "text, kind, source",
    [
        ("write to jane [at] example [dot] com now", "email", "jane [at] example [dot] com"),
        ("write to jane at example dot com now", "email", "jane at example dot com"),
        ("mail jane.doe(at)mail.example.org please", "email", "jane.doe(at)mail.example.org"),
        ("mail jаne@exаmple.com please", "email", "jаne@exаmple.com"),
        ("call plus one five five five two three four five six seven eight now", "phone", "plus one five five five two three four five six seven eight"),
        ("from １０.２０.３０.４０ today", "ip", "１０.２０.３０.４０"),
        ("pay four one one one one one one one one one one one one one one one ok", "card", "four one one one one one one one one one one one one one one one"),
    ],
)
def test_disguises_map_back_to_source(text, kind, source):
    base, more = pii.find(text)
    assert [text[a:b] for a, b in more[kind]] == [source]


@pytest.mark.parametrize("text", ["We met at the dot on the map.", "One of the two ate at noon.", "Look at it. Dot.", "", None, "seven of nine at deep space nine"])
def test_clean_texts_stay_clean(text):
    base, more = pii.find(text)
    assert not any(base.values()) and not any(more.values())


def test_table_with_nulls_long_texts_and_clashing_columns(spark):
    long = "x" * 200_000 + " a@b.co " + "9" * 50_000
    rows = [(1, None, "k"), (2, "", "k"), (3, long, "k"), (3, long, "k"), (4, "ring +1 (743) 555-3824 🙂 a@b.co", None)]
    df = spark.createDataFrame(rows, "doc_id long, text string, N_Email string").repartition(2)
    got = sorted(map(tuple, pii.detect(df).select("doc_id", "n_email", "n_ip", "n_card", "n_phone", "base_sha256", "spans").collect()))
    empty = hashlib.sha256(b"").hexdigest()
    assert got[0] == (1, 0, 0, 0, 0, empty, "") and got[1][1:] == got[0][1:]
    assert got[2] == got[3] and got[2][1] == 1 and got[2][6] == "email:200001:200007"
    assert got[4][6] == "email:25:31,phone:5:22"
    assert pii.detect(df.limit(0)).count() == 0
    assert [r[0] for r in pii.redact(df).where("doc_id = 4").select("redacted").collect()] == ["ring <phone> 🙂 <email>"]


@pytest.mark.parametrize(
    "text, kind, source, redacted",
    [
        ("mail jаne@example.com please", "email", "jаne@example.com", "mail <email> please"),
        ("mail jane@exаmple.com please", "email", "jane@exаmple.com", "mail <email> please"),
        ("ring +1 743 555 382４ now", "phone", "+1 743 555 382４", "ring <phone> now"),
    ],
)
def test_disguise_in_a_part_that_a_base_span_leaves_out(spark, text, kind, source, redacted):
    base, more = pii.find(text)
    assert [text[a:b] for a, b in more[kind]] == [source] and base == pii.base_spans(text)
    assert pii.redact(spark.createDataFrame([(text,)], "text string")).first()["redacted"] == redacted


@pytest.mark.parametrize(
    "text, kind, source",
    [
        ("host one nine two dot one six eight dot one dot one is up", "ip", "one nine two dot one six eight dot one dot one"),
        ("host 10 dot 20 dot 30 dot 40 is up", "ip", "10 dot 20 dot 30 dot 40"),
        ("ring plus one 5 five 5 two 3 four 5 six 7 eight now", "phone", "plus one 5 five 5 two 3 four 5 six 7 eight"),
        ("ring plus one two oh six one two oh six one two now", "phone", "plus one two oh six one two oh six one two"),
        ("write to jane at\nexample dot\ncom now", "email", "jane at\nexample dot\ncom"),
        ("write to jane  at  example\tdot\tcom now", "email", "jane  at  example\tdot\tcom"),
    ],
)
def test_disguises_need_no_other_words_around(text, kind, source):
    _, more = pii.find(text)
    assert [text[a:b] for a, b in more[kind]] == [source]
    _, beside = pii.find(text + " | home @ last, see you at the dot (at) noon, é")
    assert [(a, b) for a, b in beside[kind]] == more[kind]


def test_scans_stay_linear():
    import time

    for piece in (" ", "one ", "a at ", "a dot ", "@ ", "(at", "( ", "1", "one\n", "x@a dot ", ". ", "dot "):
        began = time.time()
        pii.find("a (at) b" + piece * 60_000)
        assert time.time() - began < 5, piece
