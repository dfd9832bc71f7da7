import re

import pytest

from neardup.llm import pii

TEXTS = [
    (1, "Write to Anna.Lee42@mail7.example.com or +1 (377) 555-0271. Mr. Lee and Anna Lee agree."),
    (2, "ANNA.lee42@mail7.example.com again; card 4111 1111 1111 1111, bad 4111111111111112, ip 97.51.17.173 not 97.51.17.300."),
    (3, 'token = "87e15d78b9d8ef29b6c10061e3551a60fa07e990" ssn 123-45-6789 iban DE89 3704 0044 0532 0130 00 end'),
    (4, None), (5, ""), (6, "Nothing personal here, 12 apples and 3.5 pears in 2024."),
    (7, "Мария Петрова и Иван Петров; Frau Müller, Herr Müller; Señora García"),
    (7, "Мария Петрова и Иван Петров; Frau Müller, Herr Müller; Señora García"),
    (8, "x@y.example.org," * 300), (9, "4539578763621486 and 4539578763621486"),
]


def luhn(digits):
    total = 0
    for k, c in enumerate(reversed(digits)):
        d = int(c) * (1 + k % 2)
        total += d - 9 if d > 9 else d
    return total % 10 == 0


@pytest.fixture(scope="module")
def out(spark):
    frame = spark.createDataFrame([(d, t, "a", 1) for d, t in TEXTS], "doc_id long, text string, e string, form int")
    return sorted(((r.doc_id, r.text, r.n_entities) for r in pii.replace_entities(frame, "k").collect()), key=lambda r: (r[0], r[1] or ""))


def of(out, d):
    return next(t for k, t, _ in out if k == d)


def test_originals_are_gone_and_the_rest_stays(out):
    assert len(out) == len(TEXTS)
    for d, t, n in out:
        before = next(x for k, x in TEXTS if k == d)
        if n == 0:
            assert t == before
    joined = " ".join(t or "" for _, t, _ in out)
    for gone in ("example.com", "377", "555-0271", "Lee", "lee42", "4111 1111 1111 1111", "97.51.17.173", "87e15d78", "123-45-6789", "3704 0044", "Петров", "Müller", "García", "y.example.org", "4539578763621486"):
        assert gone not in joined, gone
    assert of(out, 6) == TEXTS[5][1]
    assert re.fullmatch(r"Write to \S+@m[0-9a-f]{6}\.example\.net or \+1 \(\d{3}\) \d{3}-\d{4}\. Mr\. \S+ and \S+ \S+ agree\.", of(out, 1))


def test_coreference_gender_script(out):
    mail1 = re.search(r"\S+@\S+\.example\.net", of(out, 1))[0]
    assert of(out, 2).startswith(mail1)
    title, full = re.search(r"Mr\. (\S+) and (\S+ \S+) agree", of(out, 1)).groups()
    assert full.split()[1] == title
    assert full.split()[0] in pii.DRAWN["f"]["latin"].split()
    woman, man = re.match(r"(\S+ \S+) и (\S+ \S+);", of(out, 7)).groups()
    assert woman.split()[0] in pii.DRAWN["f"]["cyrillic"].split() and man.split()[0] in pii.DRAWN["m"]["cyrillic"].split()
    frau, herr = re.search(r"Frau (\S+), Herr (\S+);", of(out, 7)).groups()
    assert frau == herr
    assert len(set(re.findall(r"\S+@\S+", of(out, 8).replace(",", " ")))) == 1
    assert len(set(of(out, 9).split(" and "))) == 1


def test_formats(out):
    good, bad = re.search(r"card ([\d ]+), bad (\d+),", of(out, 2)).groups()
    assert len(good) == 19 and luhn(good.replace(" ", "")) and bad == "4111111111111112"
    assert re.search(r"ip 10\.\d+\.\d+\.\d+ not 97\.51\.17\.300\.", of(out, 2))
    token, ssn, iban = re.search(r'token = "([0-9a-f]{40})" ssn (9\d\d-\d\d-\d{4}) iban (DE\d\d(?: \d{4}){4} \d\d) end', of(out, 3)).groups()
    iban = iban.replace(" ", "")
    assert int("".join(str(int(c, 36)) for c in iban[4:] + iban[:4])) % 97 == 1


def test_collisions_are_redrawn(spark):
    from neardup.operators.scratch import Scratch

    forms = [("surname-latin", f"name{k}") for k in range(9_000)] + [("ssn", f"{k:09d}") for k in range(50)]
    got = pii.surrogates(spark.createDataFrame(forms, "type string, form string"), "k", Scratch(spark, "t")).collect()
    assert len(got) == len(forms) and len({(r.type, r.drawn.lower()) for r in got}) == len(forms)
    other = pii.surrogates(spark.createDataFrame(forms[:40], "type string, form string"), "other", Scratch(spark, "t")).collect()
    assert {r.form: r.drawn for r in other} != {r.form: r.drawn for r in got if r.form in {f for _, f in forms[:40]}}


def test_plan_is_native_and_empty_works(spark):
    frame = spark.createDataFrame(TEXTS[:1], "doc_id long, text string")
    plan = pii.replace_entities(frame, "k")._jdf.queryExecution().executedPlan().toString()
    assert not re.search("Python|Arrow|Pandas", plan)
    assert pii.replace_entities(frame.limit(0), "k").count() == 0


def test_a_number_in_pairs_needs_no_other_mark(spark):
    texts = [(1, "card 41 11 11 11 11 11 11 11 only"), (2, "card 4-1-1-1-1-1-1-1-1-1-1-1-1-1-1-1 only")]
    frame = spark.createDataFrame([(d, t, "a", 1) for d, t in texts], "doc_id long, text string, e string, form int")
    got = {r.doc_id: r for r in pii.replace_entities(frame, "k").collect()}
    assert all(got[d].n_entities == 1 and got[d].text != t for d, t in texts)


#: (text with entities in brackets); the rest of a text must stay.
PLANTED = [
    "Thanks, [Priya Sharma] and [Ahmed Khan] came.", "[Dr. Wei Zhang] met [Professor Smith].", "[Olga Petrova] wrote.", "It was [MARY BROWN] who called.", "then anna said: [anna lee] knows",
    "my name is [Xiulan Oduya] and", "je m'appelle [Amélie]. Bonjour", "Ich heiße [Gesa Tjaden], hallo", "меня зовут [Зульфия Каримова].", "με λένε [Γιώργος Παπάς].", "我叫[王小明]。", "मेरा नाम [रमेश] है",
    "Call [+44 20 7946 0958] or [(555) 867-5309] or [555-867-5309].", "mail [mary.brown@corp.example] now", "pay [4111-1111-1111-1111] or [378282246310005]", "iban [GB82 WEST 1234 5698 7654 32] ok", "[Prof. Dr. Anna Maria Weber] spoke",
]
CLEAN = [
    "order 2024-01-15 12345 shipped", "2024-01-15 10:30:00 and 1234567890123456", "version 1.2.3 of 300.1.2.3", "score 123 456 789 0123", "In May we met Mrs. of the house", "ISBN 978-3-16-148410-0", "Paris and London, Mary", "tel 2024 123 4567 is a date range",
    "the sk-ill", "GB00 WEST 1234 5698 7654 32 is no account", "0x1f 12.5% 1,234,567.89 $ 10.000.000", "doctor who", "Peter said hello",
]


def test_planted_entities_are_found_and_clean_texts_stay(spark):
    texts = [(k, t.replace("[", "").replace("]", "")) for k, t in enumerate(PLANTED + CLEAN)]
    got = {r.doc_id: r for r in pii.replace_entities(spark.createDataFrame(texts, "doc_id long, text string"), "k").collect()}
    for k, t in enumerate(PLANTED):
        stay, entity = re.split(r"\[[^]]*\]", t), re.findall(r"\[([^]]*)\]", t)
        found = re.fullmatch("(.+)".join(map(re.escape, stay)), got[k].text)
        assert found and got[k].n_entities == len(entity), (t, got[k])
        assert all(new != old for new, old in zip(found.groups(), entity, strict=True)), (t, got[k])
    for k, t in enumerate(CLEAN, len(PLANTED)):
        assert got[k].text == t and got[k].n_entities == 0, got[k]
    # Coreference over case, title and type; scripts and case stay.
    surname = lambda k, i=0: re.findall(r"\S+", got[k].text)[i]
    assert surname(3, 3) == surname(3, 3).upper() and got[13].text.split()[1].split("@")[0].split(".") == [x.lower() for x in re.search(r"was (\S+) (\S+) who", got[3].text).groups()]
    assert re.fullmatch(r"меня зовут [а-яА-Я-]+ [а-яА-Я-]+\.", got[8].text) and re.fullmatch(r"我叫[\u4e00-\u9fff]+。", got[10].text)
    assert got[4].text.split(": ")[1] == got[4].text.split(": ")[1].lower()
    assert re.search(r"Call \+44 \d\d \d{4} \d{4} or \(\d{3}\) \d{3}-\d{4} or \d{3}-\d{3}-\d{4}\.", got[12].text)


def test_full_number_space_grows(spark, monkeypatch):
    from neardup.operators.scratch import Scratch

    monkeypatch.setattr(pii, "GROW", 2)
    forms = [("phone", f"{k:03d}") for k in range(1_000)]
    got = pii.surrogates(spark.createDataFrame(forms, "type string, form string"), "k", Scratch(spark, "t")).collect()
    assert len({r.drawn for r in got}) == 1_000 and not {r.drawn for r in got} & {f for _, f in forms}


def test_names_begin_with_room(spark):
    assert pii.first_nonce("given-f-latin", 3) == 0 and pii.first_nonce("given-f-latin", 2_000) > 1
    assert pii.first_nonce("surname-latin", 100) == 0 and pii.first_nonce("phone", 10**9) == 0
    with pytest.raises(ValueError):
        pii.replace_entities(spark.createDataFrame([], "text string"), "")


def test_every_entity_has_a_mark():
    """The test that skips texts never skips one with an entity, on the texts above."""
    java = lambda p: re.sub(r"\\p\{Is(\w+)\}", r"\\p{\1}", p).replace("(?<four>", "(?P<four>").replace("(?<six>", "(?P<six>").replace("(?<gap>", "(?P<gap>").replace(r"\k<four>", "(?P=four)").replace(r"\k<six>", "(?P=six)").replace(r"\k<gap>", "(?P=gap)")
    import regex

    some, marks = regex.compile(java(pii.ANY)), regex.compile(java(pii.MARKS))
    texts = [t or "" for _, t in TEXTS] + [t.replace("[", "").replace("]", "") for t in PLANTED]
    for m in (m for t in texts for m in some.finditer(t)):
        assert "@" in m[0] or marks.search(m.string[max(0, m.start() - 20) : m.end()]), m[0]
