import re

from crowdgrid.llm import pii
from crowdgrid.llm.queries import op10_pii

ROWS = [
    (1, "Mail the.72@mail3.example.com or THE.72@MAIL3.EXAMPLE.COM, call +1 (504) 555-2652 now; or (504) 555-2652.", "x"),
    (2, 'card 4845168114407329 and 9807915762804490 at 169.122.221.182. token = "b44e15e09fd311c3cf3163b66d5a9875b883d8ce"', "y"),
    (3, None, None), (4, "", "z"),
    (5, "Mrs Smith met Mr. John Carter; Frau Monika Schäfer, господин Иван Петров", "z"),
    (6, "7536784127813050 4845168114407329 x 4845 1681 1440 7329", "q"),
    (6, "7536784127813050 4845168114407329 x 4845 1681 1440 7329", "q"),
    (None, "nothing here. A B 2024-01-02, version 3.", "q"),
    (8, "a@b.example.org " * 9000, "long"),
]


def luhn(s):
    return sum(int(c) if k % 2 == 0 else sum(divmod(2 * int(c), 10)) for k, c in enumerate(reversed(s))) % 10 == 0


def test_types_formats_and_coreference(spark):
    docs = spark.createDataFrame(ROWS, "doc_id long, text string, kinds string")
    out = {r.doc_id: r for r in pii.pseudonymize(docs, "k").collect()}
    first = out[1].text
    low, up = re.search(r"Mail (\S+) or (\S+),", first).groups()
    assert low.upper() == up and re.fullmatch(r"[a-z]{3}\.\d\d@[a-z]{4}\d\.example\.com", low) and low != "the.72@mail3.example.com"
    a, b = re.findall(r"\(\d{3}\) \d{3}-\d{4}", first)
    assert a == b != "(504) 555-2652" and "+1 " + a in first
    card, left, ip, secret = re.fullmatch(r'card (\d{16}) and (\d{16}) at ([\d.]+)\. token = "(\w+)"', out[2].text).groups()
    assert luhn(card) and card[0] == "4" and left == "9807915762804490" and all(0 < int(x) < 256 for x in ip.split("."))
    assert re.fullmatch("[0-9a-f]{40}", secret) and secret[:8] != "b44e15e0"
    assert re.search(rf" {card} x {card[:4]} {card[4:8]} {card[8:12]} {card[12:]}$", out[6].text)
    he, she = re.search(r"Mr\. (\w+) \w+; Frau (\w+) ", out[5].text).groups()
    assert he in pii.GIVEN_MALE and she in pii.GIVEN_FEMALE and re.search(r"господин (\w+) [а-яА-Я]+$", out[5].text).group(1) in pii.CYRILLIC_MALE
    assert out[3].text is None and out[4].text == "" and out[None].text == ROWS[7][1] and out[None].n_entities == 0
    assert out[8].n_entities == 9000 and len(set(out[8].text.split())) == 1
    assert pii.pseudonymize(docs.limit(0), "k").count() == 0 and pii.pseudonymize(docs, "k").count() == len(ROWS)


def test_collisions_are_resolved(spark, monkeypatch):
    """With a stream that hardly varies, rounds must part the entities."""
    plain = pii.stream_of
    monkeypatch.setattr(pii, "stream_of", lambda kind, normal, turn, key: plain(kind, pii.F.substring(normal, -1, 1), turn, key))
    names = [f"user{k}7@mail.example.com" for k in range(6)] + ["solo@mail.example.com"]
    docs = spark.createDataFrame([(k, f"x {n} y {names[0]} z") for k, n in enumerate(names)], "doc_id long, text string")
    out = {r.doc_id: re.findall(r"\S+@\S+", r.text) for r in pii.pseudonymize(docs, "k").collect()}
    assert len({x[0] for x in out.values()}) == len(names) and len({x[1] for x in out.values()}) == 1
    assert out[0][0] == out[0][1] and not {x[0] for x in out.values()} & set(names)


def test_whole_table_distinct_and_gone(spark, sf):
    before = {r.doc_id: r.text for r in spark.read.parquet(f"{sf}/documents.parquet").collect()}
    after = {r.doc_id: r for r in op10_pii(spark, sf).collect()}
    assert before.keys() == after.keys()
    find = re.compile(r"[\w.+-]+@[\w-]+(?:\.[\w-]+)+|\+\d \(\d{3}\) \d{3}-\d{4}")
    pairs = {}
    for i, text in before.items():
        old, new = find.findall(text), find.findall(after[i].text)
        assert len(old) == len(new)
        for x, y in zip(old, new, strict=True):
            assert x != y and pairs.setdefault(x.lower(), y.lower()) == y.lower()
    assert pairs and len(set(pairs.values())) == len(pairs)
    clean = [i for i in before if not after[i].n_entities]
    assert clean and all(before[i] == after[i].text for i in clean)


def test_small_spaces_and_other_scripts_end(spark):
    """More addresses than one letter can part, and letters without an alphabet of their own."""
    names = [f"{chr(97 + k % 26)}@{'xyz'[k // 26]}.com" for k in range(60)] + ["李雷@例子.com", "øß@x.com", "שלום@x.com"]
    docs = spark.createDataFrame(list(enumerate(names)), "doc_id long, text string")
    out = {r.doc_id: r.text for r in pii.pseudonymize(docs, "k").collect()}
    assert len(set(out.values())) == len(names) and not set(out.values()) & set(names)
    assert all(re.fullmatch(r"\S+@(\S+\.)?example\.com", x) for x in out.values())
    other = spark.createDataFrame([(1, "bob@firma.de, BOB@MAIL.FIRMA.DE")], "doc_id long, text string")
    assert re.fullmatch(r"[a-z]{3}@[a-z]{5}\.example, [A-Z]{3}@[A-Z]{4}\.[A-Z]{5}\.EXAMPLE", pii.pseudonymize(other, "k").first().text)
    for k in (60, 61, 62):
        assert not set(names[k].split("@")[0]) & set(out[k].split("@")[0])


def test_very_long_matches(spark):
    """A name of 100,000 labels, a long local part, digits and letters: no deep recursion, and time in proportion to length."""
    import time

    rows = [(1, "x a@" + "b." * 100_000 + "com"), (2, "a" * 100_000 + "@mail.example.org"), (3, "+1 " + "23 " * 50_000), (4, "Mr " + "A" + "b" * 100_000), (5, "1234 " * 40_000), (6, "token = " + "aZ9" * 40_000), (7, "a." * 100_000)]
    start = time.time()
    out = {r.doc_id: r for r in pii.pseudonymize(spark.createDataFrame(rows, "doc_id long, text string"), "k").collect()}
    assert time.time() - start < 120
    assert out[1].n_entities == 1 and out[1].text.endswith("com") and "example" in out[1].text
    assert re.fullmatch(r"[a-z]{100000}@[a-z]{4}\.example\.org", out[2].text) and out[2].text[:20] != "a" * 20
    assert re.fullmatch(r"Mr [A-Z][a-z]+", out[4].text) and len(out[4].text) < 40
    assert out[7].text == rows[6][1] and len(out[6].text) == len(rows[5][1])


def test_forms_of_one_entity_stay_apart_from_others(spark, monkeypatch):
    """An entity's second form meets another entity's surrogate: one of them takes a later round, in all its forms."""
    rows = [("name", "ann lee", "Ann Lee"), ("name", "ann lee", "Mrs Ann Lee"), ("name", "bo ray", "Mr Bo Ray")]
    monkeypatch.setattr(pii, "surrogate", lambda m, kind, normal, turn, key: pii.F.when(turn > 0, pii.F.concat(normal, pii.F.lit(" later"))).when(m == "Ann Lee", "Own One").otherwise("Same One"))
    got = pii.exceptions_of(spark.createDataFrame(rows, "kind string, normal string, m string"), "k").collect()
    assert [(r.normal, r.turn) for r in got] == [("bo ray", 1)]
