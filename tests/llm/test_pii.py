"""Surrogates for personal data."""

from __future__ import annotations

import re

import pytest

from pyspark.sql import functions as F

from latticetext.llm import pii
from latticetext.llm.common import Stage

KIND = "doc_id long, text string, n_entities string, m string"


@pytest.fixture(scope="module")
def run(spark):
    def go(texts, key="k", **options):
        df = spark.createDataFrame([(i, t, "x", "y") for i, t in enumerate(texts)], KIND)
        return [r for r in pii.replace_personal_data(df, key, **options).orderBy("doc_id").collect()]

    return go


def shape(s):
    return re.sub(r"[a-z]", "a", re.sub(r"[A-Z]", "A", re.sub(r"\d", "9", s)))


def luhn(d):
    x = [int(c) for c in d][::-1]
    return sum(x[::2] + [sum(divmod(2 * v, 10)) for v in x[1::2]]) % 10 == 0


def test_kinds_keep_their_form(run):
    texts = [
        "bosbt.42@mail8.example.com", "+1 (988) 555-2485", "4111 1111 1111 1111", "4041894974608795", "123-45-6789", "DE89370400440532013000",
        'token = "1beb58b8af68854f0e01b4ad40cdbb6ae7f578ae"', "password=b7db7aa4a5fcc78305",
    ]
    rows = run(texts)
    for t, r in zip(texts, rows):
        assert r["text"] != t and shape(r["text"]) == shape(t) if "=" not in t else r["text"] != t
        assert r["n_entities"] == 1
    assert rows[0]["text"].endswith(".com") and rows[1]["text"].startswith("+1 (")
    assert luhn(rows[2]["text"].replace(" ", "")) and luhn(rows[3]["text"]) == luhn(texts[3])
    assert re.fullmatch(r'token = "[0-9a-f]{40}"', rows[6]["text"]) and re.fullmatch(r"password=[0-9a-f]{18}", rows[7]["text"])


def test_addresses(run):
    r = run(["from 42.144.35.254. to 10.0.0.1, v 1.2.3 and 300.1.1.1"])[0]
    m = re.fullmatch(r"from (\d+\.\d+\.\d+\.\d+)\. to (\d+\.\d+\.\d+\.\d+), v 1\.2\.3 and 300\.1\.1\.1", r["text"])
    assert m and r["n_entities"] == 2 and all(int(x) < 256 for g in m.groups() for x in g.split("."))


def test_names_keep_gender_and_script(run):
    r = run(["Mr. John Smith saw Mrs. Anna Müller and Mr. John Smith.", "Dr Иван met Emma Stone"])
    a = re.fullmatch(r"Mr\. (\w+) (\w+) saw Mrs\. (\w+) (\w+) and Mr\. (\w+) (\w+)\.", r[0]["text"])
    assert a and a[1] in pii.MALE and a[3] in pii.FEMALE and a[1] == a[5] and a[2] == a[6] and a[1] != "John" and a[3] != "Anna"
    b = re.fullmatch(r"Dr (\w+) met (\w+) (\w+)", r[1]["text"])
    assert b and re.fullmatch("[А-Я][а-я]+", b[1]) and b[2] in pii.FEMALE


def test_coreference_and_distinctness(run, spark):
    mails = [f"u{i}@a.example.org" for i in range(400)] + [f"{i:03d}-45-6789" for i in range(300)] + [f"4.3.{i}.1" for i in range(200)]
    rows = run([" ".join(mails), " ".join(mails[::-1]), mails[5].upper()])
    once, back = rows[0]["text"].split(), rows[1]["text"].split()
    assert once == back[::-1] and len(set(once)) == len(mails)
    assert rows[2]["text"].lower() == once[5] and rows[2]["text"].split("@")[0].isupper()
    known = pii.assigned(pii.entities(spark.createDataFrame([(" ".join(mails),)], "text string")), "k", Stage(spark, "test"))
    assert known.count() == len(mails) and pii.collisions(known).count() == 0


def test_keys_differ_and_repeat(run):
    t = ["bosbt.42@mail8.example.com 42.144.35.254"]
    assert run(t)[0]["text"] == run(t)[0]["text"] != run(t, key="other")[0]["text"]


def test_a_colliding_candidate_is_passed_over(run):
    """The second number is the first one's candidate: the first gets another, and a text that holds the address alone agrees."""
    plain = run(["call +1 (988) 555-2485"], check=False)[0]["text"].removeprefix("call ")
    rows = run([f"call +1 (988) 555-2485 or {plain}", "+1 (988) 555-2485", plain])
    a, b = rows[0]["text"].removeprefix("call ").split(" or ")
    assert len({a, b, plain, "+1 (988) 555-2485"}) == 4 and rows[1]["text"] == a and rows[2]["text"] == b
    mail = run(["x4@a.org"], check=False)[0]["text"]
    rows = run([f"x4@a.org {mail}", "X4@A.org"])
    assert rows[1]["text"].lower() == rows[0]["text"].split()[0] != mail and rows[1]["text"][0].isupper()


def test_a_crowded_form_has_no_clash(run, spark):
    """60 of the 105 names of two such letters: no surrogate is another person's name, and all differ."""
    names = [c.upper() + v for v in "aeiou" for c in "bcdfghjklmnp"]
    rows = run([f"Ms {n} came." for n in names] + [f"Then {names[0]} and Ms {names[0]} met."])
    got = [r["text"].removeprefix("Ms ").removesuffix(" came.") for r in rows[:-1]]
    assert len(set(got)) == 60 and not set(got) & set(names)
    assert rows[-1]["text"] == f"Then {got[0]} and Ms {got[0]} met."


def test_names_by_context_and_alone(run):
    texts = [
        "Fatima Okafor called. Wei Zhang did not.", "Mary Okafor spoke; later Okafor left with Okafors.", "My name is Tunde Bakare. Bakare it is.", "Regards,\nIlse Aichinger", "Okafor alone is a word here.",
        "The Big Apple and New York are no persons; by Then Or Now.",
    ]
    rows = [r["text"] for r in run(texts)]
    okafor = rows[1].split()[1].rstrip(";")
    assert "Okafor " not in rows[0] + rows[1] and rows[0].split()[1] == okafor and rows[1].split()[4] == okafor and rows[1].endswith("with Okafors.")
    assert rows[0].split()[0] in pii.FEMALE and "Zhang" not in rows[0] and "Bakare" not in rows[2] and "Aichinger" not in rows[3] and rows[3].startswith("Regards,\n")
    assert rows[4] == texts[4] and rows[5].startswith("The Big Apple and New York are no persons; by ")


def test_turns_end_without_collisions(spark):
    full = spark.createDataFrame([("ip", f"{a}") for a in ("1.2.3.4",)], "kind string, entity string")
    taken = full.unionByName(full.select("kind", pii.candidate(F.col("kind"), F.col("entity"), "k").alias("entity")))
    known = pii.assigned(taken, "k", Stage(spark, "test"))
    assert pii.collisions(known).count() == 0 and known.filter("turn > 0").count() >= 1


def test_clean_null_and_empty(run, spark, sf):
    clean = ["", "nothing personal: 12.5, 2024, a-b, 3/4 and v1.2.3", None, " \n", "x" * 50_000 + " 1 2 3"]
    rows = run(clean)
    assert [r["text"] for r in rows] == clean and all(r["n_entities"] == 0 for r in rows) and rows[0]["m"] == "y"
    assert pii.replace_personal_data(spark.createDataFrame([], KIND), "k").count() == 0


def test_table_by_plain_patterns(spark, sf):
    """Nothing that the table's personal data looks like stays; the rest of each text does."""
    docs = spark.read.parquet(f"{sf}/documents.parquet").select("doc_id", "text")
    before = {r["doc_id"]: r["text"] for r in docs.collect()}
    plain = re.compile(r"[\w.+-]+@[\w.-]+\.\w+|\b\d{1,3}(?:\.\d{1,3}){3}\b|\+1 \(\d{3}\) \d{3}-\d{4}|\b\d{16}\b|token = \"\w{40}\"|password=\w{18}")
    n = 0
    for r in pii.replace_personal_data(docs, "k").collect():
        old, new = plain.findall(before[r["doc_id"]]), r["text"]
        n += len(old)
        assert not any(o in new for o in old) and r["n_entities"] == len(old)
        assert plain.split(before[r["doc_id"]]) == plain.split(new)
    assert n > 5


def test_main_path_is_native(spark, sf):
    plan = pii.replace_personal_data(spark.read.parquet(f"{sf}/documents.parquet"), "k")._jdf.queryExecution().toString()
    assert "Python" not in plan and "Arrow" not in plan and "Pandas" not in plan
