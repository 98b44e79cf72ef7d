"""Account numbers are found whatever stands next to them."""

from __future__ import annotations

import random
import re
from string import ascii_uppercase

import pytest

from actlift.llm import pii

GOOD = ["DE89370400440532013000", "GB29NWBK60161331926819", "NO9386011117947", "BE68539007547034", "MT84MALT011000012345MTLCAST001S"]


def check_digits(country, account):
    turned = "".join(str(int(c, 36)) for c in account + country + "00")
    return f"{country}{98 - int(turned) % 97:02d}{account}"


def spans(spark, texts):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return {r["doc_id"]: [x for x in r["spans"].split(",") if x.startswith("iban")] for r in pii.digest(docs).collect()}


def grouped(n):
    return " ".join(n[k : k + 4] for k in range(0, len(n), 4))


def test_what_follows_a_number_does_not_hide_it(spark):
    texts, want = [], []
    for number in GOOD:
        for form in (number, grouped(number)):
            for before, after in (("pay ", " Thanks"), ("", " BIC NWBKGB2L"), ("IBAN: ", " 24 May"), ("(", ")"), ("AB12 CD34 EF56 GH78 ", " X"), ("😀 ", " OK THEN ALL UPPER CASE TEXT GOES ON AND ON 1234"), ("", "")):
                texts.append(before + form + after)
                want.append([f"iban:{len(before)}:{len(before) + len(form)}"])
    got = spans(spark, texts)
    assert [(texts[k], got[k]) for k in range(len(texts))] == list(zip(texts, want, strict=True))


def test_numbers_in_a_row(spark):
    for form in (str, grouped):
        text, want = "", []
        for number in GOOD * 3:
            want.append(f"iban:{len(text)}:{len(text) + len(form(number))}")
            text += form(number) + " "
        assert spans(spark, [text])[0] == want


def test_wrong_numbers_and_other_countries(spark):
    own, short = check_digits("ZZ", "A1B2C3D4E5F6G7"), check_digits("ZZ", "A1B2C3D4E5")
    too_long = check_digits("ZZ", "7" * 31)
    texts = ["DE89370400440532013001 Thanks", "xDE89370400440532013000 a", "1DE89370400440532013000", "DE89370400440532013000X", f"{own} Thanks", f"{short} a", f"{too_long} a", None, "", "AB12 " * 4000]
    got = spans(spark, texts)
    assert [len(got[k]) for k in range(9)] == [0, 1, 0, 0, 1, 0, 0, 0, 0]
    assert got[4] == [f"iban:0:{len(own)}"]


@pytest.mark.parametrize("seed", range(2))
def test_random_texts_against_plain_search(spark, seed):
    r, sizes = random.Random(seed), {c: n for n, codes in pii.IBAN_LENGTHS.items() for c in codes.split()}

    def number():
        c = r.choice(sorted(sizes))
        return check_digits(c, "".join(r.choice("0123456789" * 3 + ascii_uppercase) for _ in range(sizes[c] - 4)))

    def piece():
        return r.choice([number, lambda: grouped(number()), lambda: "AB12", lambda: "Thanks", lambda: "OK", lambda: "7", lambda: "é", lambda: ";"])()

    def plain(text):
        out, free = [], 0
        for m in re.finditer(r"(?<![A-Z0-9])[A-Z]{2}[0-9]{2}", text):
            if m.start() < free:
                continue
            ends = []
            for e in range(m.start() + 15, min(len(text), m.start() + 67) + 1):
                body = text[m.start() : e]
                if not re.fullmatch(r"[A-Z0-9]+( [A-Z0-9]+)*", body) or re.match("[A-Z0-9]", text[e : e + 1]):
                    continue
                flat = body.replace(" ", "")
                if 15 <= len(flat) <= 34 and int("".join(str(int(c, 36)) for c in flat[4:] + flat[:4])) % 97 == 1:
                    ends.append((len(flat) == sizes.get(flat[:2]), e))
            if ends:
                free = max(ends)[1]
                out.append(f"iban:{m.start()}:{free}")
        return out

    texts = ["".join(piece() + r.choice([" ", " ", " ", "  ", ", "]) for _ in range(r.randint(1, 12))) for _ in range(150)]
    got = spans(spark, texts)
    assert [got[k] for k in range(len(texts))] == [plain(t) for t in texts]
    assert sum(map(len, got.values())) > 150
