"""Personal data: coreference, distinctness, formats, check digits, odd rows."""

import re

import pytest
from pyspark.sql import functions as F

from goodcrawl.llm import pii


def texts_of(spark, texts, key="k"):
    docs = spark.createDataFrame(list(enumerate(texts)), "doc_id long, text string")
    return [r.text for r in sorted(pii.replaced(docs, key).collect(), key=lambda r: r.doc_id)]


def test_persons_are_one_however_addressed_and_stay_apart(spark):
    a, b, c, d = texts_of(spark, ["Mr. Jo Smith", "Mr Jo Smith", "Mr Pat Smith", "Mrs Jo Smith"])
    bare = lambda t: t.replace(".", "").split(" ", 1)[1]
    assert bare(a) == bare(b) != bare(c) and bare(d) not in (bare(a), bare(c))
    assert {bare(t).split()[1] for t in (a, b, c, d)} == {bare(a).split()[1]}


def test_bare_mentions(spark):
    (out,) = texts_of(spark, ["Mr. John Smith came. Then Smith left; John Smith laughed, Smithers and Johnny too. John!"])
    given, surname = re.match(r"Mr\. (\w+) (\w+) came", out).groups()
    assert out == f"Mr. {given} {surname} came. Then {surname} left; {given} {surname} laughed, Smithers and Johnny too. {given}!" and surname != "Smith"
    (two,) = texts_of(spark, ["Mr. John Smith and Mrs. John O'Brien-Jones; John O'Brien-Jones, Smith, O'Brien-Jones"])
    names = re.match(r"Mr\. (\w+) (\w+) and Mrs\. (\w+) ([\w'-]+); (\w+) ([\w'-]+), (\w+), ([\w'-]+)$", two).groups()
    assert names[0:2] != names[2:4] and names[4:6] == names[2:4] and names[6] == names[1] and names[7] == names[3] and "O'Brien" not in two


PHONES = ["(555) 123-4567", "555-123-4567", "555.123.4567", "+15551234567", "+44 20 7946 0958", "+33 1 23 45 67 89", "+49 30 12345678", "01 23 45 67 89", "+1 (017) 555-7713"]


def test_phone_forms(spark):
    docs = spark.createDataFrame([(i, f"call {p}, now") for i, p in enumerate(PHONES)] + [(100, "on 2024-01-15 at 10.30, item 12345 of 100 000")], "doc_id long, text string")
    got = {r.doc_id: r for r in pii.replaced(docs, "k").collect()}
    for i, p in enumerate(PHONES):
        assert got[i].entities == [p] and got[i].kinds == ["phone"], p
        new = got[i].text[5:-5]
        assert new != p and re.sub(r"\d", "0", new) == re.sub(r"\d", "0", p)
    assert got[100].entities == []
    same = texts_of(spark, ["+1 555 123 4567", "+15551234567", "+1-555-123-4567"])
    assert len({re.sub(r"\D", "", t) for t in same}) == 1


def iban_rest(x):
    x = x.replace(" ", "")
    return int("".join(str(int(c, 36)) for c in x[4:] + x[:4])) % 97


def test_account_check_digits(spark):
    valid = ["DE89370400440532013000", "GB29NWBK60161331926819", "DE89 3704 0044 0532 0130 00", "FR1420041010050500013M02606"]
    assert all(iban_rest(x) == 1 for x in valid)
    out = texts_of(spark, [*valid, "DE88370400440532013000"])
    assert all(iban_rest(x) == 1 for x in out[:4]) and iban_rest(out[4]) != 1
    assert out[0] == out[2].replace(" ", "") and all(x[:2] == y[:2] and x != y for x, y in zip(valid, out, strict=False))


def test_key_is_required_and_matters(spark):
    docs = spark.createDataFrame([(1, "a.b@c.example")], "doc_id long, text string")
    with pytest.raises(ValueError):
        pii.replaced(docs, "")
    assert texts_of(spark, ["a.b@c.example"], "k") != texts_of(spark, ["a.b@c.example"], "other")


def test_ledger_ends_and_keeps_persons_apart(spark, monkeypatch):
    monkeypatch.setattr(pii, "GIVEN", {k: v[:1] for k, v in pii.GIVEN.items()})  # one listed name: nearly all collide
    given = ["Al", "Bo", "Cy", "Di", "Ed", "Fay", "Guy", "Leo"]
    found = spark.createDataFrame([(f"{t} {g} Smith",) for g in given for t in ("Mr.", "Mr", "Mrs")], "entity string")
    rows = pii.ledger(found, "k").collect()
    persons = {}
    for r in rows:
        persons.setdefault((r.entity.startswith("Mrs"), r.entity.split()[1]), set()).add(r.surrogate.split(" ", 1)[1])
    shown = [(k[0], *v) for k, v in persons.items()]
    assert all(len(v) == 1 for v in persons.values()) and len(set(shown)) == len(shown) == 16


def test_odd_rows_and_query(spark, tmp_path):
    docs = spark.createDataFrame([(1, "Mr. Al Ray"), (1, "Mr. Al Ray"), (None, "x@y.example"), (2, None), (3, ""), (4, "z " * 50_000 + "x@y.example")], "doc_id long, text string")
    docs.withColumns({"entities": F.lit(1), "_t": F.lit("q")}).write.parquet(str(tmp_path / "documents.parquet"))
    rows = pii.op6_pii_surrogates(spark, str(tmp_path)).collect()
    got = {}
    for r in rows:
        got.setdefault(r.doc_id, []).append(r)
    assert len(rows) == 6 and got[1][0] == got[1][1] and got[1][0].n_name == 1 and got[2][0].text is None and got[3][0].text == "" and got[3][0].replaced == 0
    assert got[4][0].text.endswith(got[None][0].text) and got[None][0].n_email == 1
    docs.limit(0).write.parquet(str(tmp_path / "none/documents.parquet"))
    assert pii.op6_pii_surrogates(spark, str(tmp_path / "none")).count() == 0
