"""Personal data: keyed, type-consistent surrogates, in DataFrame and SQL functions only.

One pattern finds e-mail addresses, secrets, IP addresses, IBANs, social security, phone
and card numbers, and names: after a title, by a known given name (capitalised, in capitals,
or in lower case before a known surname), or after a phrase such as "my name is", in several
scripts. Numbers must hold: cards and IBANs their check digits, IP addresses bytes; others
stay as they are, as do dates and plain numbers.

Each entity has a type and canonical forms (case folded, digits only, ...) of its parts. The
surrogate of a form is drawn from a SHA-256 stream of (key, type, form, nonce):

* e-mails keep the shape of their local part and get a reserved domain; an address made of a
  given name and a surname follows the surrogates of these names;
* numbers keep length and marks, phone numbers their country code too; cards and IBANs get
  check digits that hold, IP addresses come from reserved ranges;
* given names get one of the same gender and script (neutral where the gender isn't known),
  surnames one of the same script, both in the original's case.

Equal canonical forms get equal surrogates everywhere (coreference: ``Mr Lee``, ``Anna Lee``
and ``anna.lee@...`` share the surname's). Collision checks run over the whole corpus: when
two forms of a type draw one surrogate, or a surrogate is itself a form of the corpus, all
but the first draw again with the next nonce, until all differ. Names are longer where there
are many; numbers and addresses grow where their space is full: format goes before distinctness.

The pattern runs over every text once, and what it found is written beside the rows. Only
rows with entities are joined to their surrogates; others pass by.

Defined results: null and empty texts stay as they are, with 0 entities; repeated rows
are replaced alike; all other columns stay, whatever their names.
"""

from __future__ import annotations

import re

from pyspark.sql import Column, DataFrame, Window, functions as F

from neardup.operators.scratch import Scratch

ROUNDS = 60
#: From this nonce on numbers grow by a digit a round, and addresses leave their range.
GROW = 6

# Fixed word lists: titles, given names by gender (Latin, Cyrillic, Greek script) and frequent surnames.
TITLES = (
    "Mr Mrs Ms Miss Mx Sir Madam Dr Doctor Prof Professor Madame Mme Mlle Monsieur Docteur Professeur Frau Herr Doktor Señora Señor Señorita Sra Sr Srta Doctora Profesor Profesora "
    "Господин Госпожа Доктор Профессор Κύριος Κυρία"
)
GIVEN = {
    "f": "Mary Patricia Jennifer Linda Elizabeth Barbara Susan Jessica Sarah Karen Maria María Anna Julia Laura Sophie Camille Charlotte Lucia Lucía Carmen Sabine Petra Heike Isabel Claire Emily Olivia Emma Priya Aisha Fatima Leila Yuki Mei Ingrid Olga Natasha Svetlana Katarzyna Chiara Giulia "
    "Анна Мария Ольга Елена Наталья Светлана Татьяна Ирина Μαρία Ελένη",
    "m": "James John Robert Michael William David Richard Joseph Thomas Charles Daniel Peter Paul Hans Stefan Jürgen Pierre Jean Louis Carlos Miguel José Pablo Antonio Ahmed Mohammed Muhammad Omar Ali Raj Arjun Hiroshi Kenji Wei Ivan Dmitri Sergei Giovanni Marco Lars Piotr Andrew George Matthew "
    "Иван Сергей Алексей Дмитрий Пётр Николай Михаил Γιώργος Νίκος",
}
SURNAMES = "smith johnson williams brown jones miller davis garcia garcía rodriguez martinez lopez lópez wilson anderson taylor thomas moore martin lee thompson white harris clark lewis walker hall young king wright khan sharma patel singh zhang wang chen liu kim nguyen tanaka sato petrov ivanov müller mueller schmidt schneider fischer weber meyer dubois moreau laurent rossi"
# Fixed phrases that lead to a name, and those before names in scripts without capitals.
LEADS = ("my name is", "My name is", "je m'appelle", "Je m'appelle", "me llamo", "Me llamo", "mi nombre es", "Mi nombre es", "ich heiße", "Ich heiße", "mein Name ist", "Mein Name ist", "меня зовут", "Меня зовут", "με λένε", "Name:", "name:")
PLAIN_LEADS = {"han": ("我叫", "我的名字是", "我是"), "arabic": ("اسمي ",), "devanagari": ("मेरा नाम ",)}
# Fixed word lists: surrogate given names, none of them above.
DRAWN = {
    "f": {"latin": "Alva Brenna Corinne Delphine Edda Fenja Greta Hilda Imelda Jolanda Katrin Leona Mirella Nadia Odile Paloma Quirina Rosalind Selma Thea Ulla Verena Wilma Xenia Yvonne Zelda", "cyrillic": "Алина Вера Галина Дарья Жанна Зоя Инна Лариса Нина Полина Раиса Тамара"},
    "m": {"latin": "Alvin Bruno Cedric Dario Edgar Fabian Gustav Hector Ivo Jasper Konrad Leander Marius Norbert Oskar Pascal Quentin Rufus Silvan Tobias Ulrich Victor Wendel Xaver Yannick Zeno", "cyrillic": "Борис Вадим Глеб Егор Захар Кирилл Лев Марк Олег Роман Тимур Яков"},
    "n": {"latin": "Ariel Briar Cameo Devon Ellery Finley Harley Indigo Jules Kit Lennox Marlow Noor Ocean Perrin Quill Rowan Sage Tatum Umber Vesper Wren Yael Zephyr", "cyrillic": "Саша Женя Валя Слава Шура Паша"},
}
# Fixed syllables for surrogate surnames, and for given names in the scripts without a list.
SYLLABLES = {
    "latin": "bar ven mor lin tas kel dro fen gar hol mir nor pel rud sol tam",
    "cyrillic": "бар вен мор лин тас кел дро фен гар хол мир нор пел руд сол там",
    "greek": "βαρ κελ λιν μορ νορ πελ ρουδ σολ ταμ φεν χολ δρο",
    "han": "安 柏 晨 东 恩 芳 广 海 佳 康 兰 明",
    "arabic": "سا مي نو را لي دا فا يا كا تا",
    "devanagari": "रा मी ना सु वि का ली दे गो पा",
}


def _either(words: str | list[str]) -> str:
    """A pattern for any of the words, common beginnings shared, so that a mismatch shows at the first letter."""
    tree: dict = {}
    for w in words.split() if isinstance(words, str) else words:
        at = tree
        for c in w:
            at = at.setdefault(c, {})
        at[""] = {}

    def render(node: dict) -> str:
        ways = [re.escape(c) + render(then) for c, then in sorted(node.items()) if c]
        inner = "" if not ways else ways[0] if len(ways) == 1 and "" not in node else f"(?:{'|'.join(ways)})"
        return inner + ("?" if "" in node and ways else "")

    return render(tree)


def _cased(words: str) -> list[str]:
    return [x for w in words.split() for x in (w, w.upper())]


_CAP = r"\p{Lu}[\p{L}'’-]+"
_ALL_TITLES, _ALL_GIVEN = _either(TITLES), _either(_cased(" ".join(GIVEN.values())))
_LOW_GIVEN, _LOW_SURNAMES = _either(" ".join(GIVEN.values()).lower()), _either(SURNAMES)
_START, _END = r"(?<![\p{L}\p{N}])", r"(?![\p{L}\p{N}])"
_SCRIPT = {"cyrillic": "Cyrillic", "greek": "Greek", "han": "Han", "arabic": "Arabic", "devanagari": "Devanagari"}
_PLAIN_NAMES = {"han": r"\p{IsHan}{2,4}", "arabic": r"\p{IsArabic}{2,}(?: \p{IsArabic}{2,})?", "devanagari": r"[\p{IsDevanagari}]{2,}(?: (?!है)[\p{IsDevanagari}]{2,})?"}
# Cheap tests of the first letter stand before those of what goes ahead.
_NAMES = [
    rf"(?=\p{{Lu}}){_START}(?:(?:{_ALL_TITLES})\.? ){{1,2}}{_CAP}(?: {_CAP})?",
    rf"(?=\p{{Lu}}){_START}(?:{_ALL_GIVEN}) (?:(?:{_ALL_GIVEN}) )?{_CAP}",
    rf"{_START}(?=\p{{Ll}})(?:{_LOW_GIVEN}) (?:{_LOW_SURNAMES}){_END}",
    rf"(?=\p{{Lu}})(?<=(?:{'|'.join(map(re.escape, LEADS))}) ){_CAP}(?: {_CAP}){{0,2}}",
    *(rf"(?=\p{{Is{_SCRIPT[k]}}})(?<={'|'.join(leads)}){_PLAIN_NAMES[k]}" for k, leads in PLAIN_LEADS.items()),
]
#: (type, pattern) in order of precedence.
PATTERNS = [
    ("email", r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}"),
    ("secret", r"(?<![A-Za-z0-9])(?:[0-9a-f]{32,128}|(?:sk|pk|ghp|gho|xox[bp]|AKIA)[-_]?[A-Za-z0-9_-]{16,})(?![A-Za-z0-9])"),
    ("iban", r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])"),
    ("ip", r"(?<![0-9.])(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?![0-9]|\.[0-9])"),
    (
        "card",
        r"(?<![0-9-])(?:[0-9]{13,19}|[0-9]{4}(?<four>[ -])[0-9]{4}\k<four>[0-9]{4}\k<four>[0-9]{4}(?:\k<four>[0-9]{3})?|[0-9]{4}(?<six>[ -])[0-9]{6}\k<six>[0-9]{4,5}"
        r"|[0-9]{2}(?:[ -][0-9]{2}){6,8}|[0-9](?:[ -][0-9]){12,18})(?![0-9]|-[0-9])",
    ),
    ("ssn", r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"),
    (
        "phone",
        r"(?<![0-9])\+[0-9]{1,3}[ .-]?(?:\([0-9]{1,4}\) ?)?[0-9]{2,4}(?:[ .-]?[0-9]{2,4}){1,4}(?![0-9])|(?<![0-9.])\([0-9]{2,4}\) ?[0-9]{3,4}[ .-][0-9]{3,4}(?![0-9]|[.-][0-9])"
        r"|(?<![0-9.-])(?<![0-9] )[0-9]{3}(?<gap>[ .-])[0-9]{3}\k<gap>[0-9]{4}(?![0-9]|[.-][0-9])",
    ),
    ("name", "|".join(f"(?:{x})" for x in _NAMES)),
]
ANY = "|".join(f"(?:{p})" for _, p in PATTERNS)
#: Of every entity some part matches this; most texts have none and skip the long pattern.
MARKS = "|".join([
    r"[0-9][0-9 ().-]{5}[0-9]", "[A-Z]{2}[0-9]{2}", "[0-9a-f]{32}", "(?:sk|pk|ghp|gho|xox|AKIA)[-_A-Za-z0-9]{16}",
    rf"(?=\p{{Lu}})(?:(?:{_ALL_TITLES})\.?|{_ALL_GIVEN}) \p{{Lu}}", rf"(?:^|[^\p{{L}}\p{{N}}])(?:{_LOW_GIVEN}) (?:{_LOW_SURNAMES})", rf"(?:{_either(list(LEADS))}) \p{{Lu}}", _either([x for v in PLAIN_LEADS.values() for x in v]),
])


def _q(s: str) -> str:
    """A SQL string literal."""
    return "'" + s.replace("\\", "\\\\").replace("'", "\\'") + "'"


def entities(text: str = "text") -> Column:
    """Array of the possible entities of a text, in order; empty for null."""
    return F.expr(f"CASE WHEN contains({text}, '@') OR {text} RLIKE {_q(MARKS)} THEN regexp_extract_all({text}, {_q(ANY)}, 0) ELSE CAST(array() AS ARRAY<STRING>) END")


def kind_of(entity: str) -> str:
    """SQL for an entity's type; null where its check digits or bytes don't hold."""
    digits = f"regexp_replace({entity}, '[^0-9]', '')"
    plain = f"replace({entity}, ' ', '')"
    holds = {
        "card": f"({luhn_sum(digits)}) % 10 = 0", "iban": f"({mod97(plain)}) = 1",
        "ip": f"forall(split({entity}, '[.]'), x -> CAST(x AS INT) <= 255)",
    }
    cases = " ".join(
        f"WHEN regexp_like({entity}, {_q('^(?:' + p + ')$')}) THEN " + (f"CASE WHEN {holds[t]} THEN {_q(t)} END" if t in holds else _q(t)) for t, p in PATTERNS if t != "name"
    )
    # A name may need the words before it to be found, so it is what is left.
    return f"CASE {cases} ELSE 'name' END"


def _script(word: str) -> str:
    return "CASE " + " ".join(f"WHEN {word} RLIKE '\\\\p{{Is{name}}}' THEN '{k}'" for k, name in _SCRIPT.items()) + " ELSE 'latin' END"


def _given_type(word: str) -> str:
    lists = {g: ", ".join(_q(x.lower()) for x in GIVEN[g].split()) for g in GIVEN}
    return f"concat('given-', CASE WHEN {word} IN ({lists['f']}) THEN 'f' WHEN {word} IN ({lists['m']}) THEN 'm' ELSE 'n' END, '-', {_script(word)})"


def titles_in(entity: str) -> str:
    """SQL for the number of titles before a name."""
    title = _q("^(?:" + _ALL_TITLES + ")[.]?$")
    words = f"split({entity}, ' ')"
    return f"CASE WHEN NOT regexp_like({words}[0], {title}) THEN 0 WHEN size({words}) > 2 AND regexp_like(get({words}, 1), {title}) THEN 2 ELSE 1 END"


def _named_mail() -> str:
    return _q(rf"^(?:{_LOW_GIVEN})[._-]\p{{L}}{{2,}}$")


def parts_of(kind: str, entity: str) -> str:
    """SQL for the array of (type, form) whose surrogates an entity needs."""
    digits = f"regexp_replace({entity}, '[^0-9]', '')"
    one = lambda t, form: f"array(named_struct('type', {t}, 'form', {form}))"
    local, domain = f"lower(substring_index({entity}, '@', 1))", f"lower(substring_index({entity}, '@', -1))"
    first, last = (f"regexp_extract({local}, '^(.*)[._-](.*)$', {i})" for i in (1, 2))
    tied = f"""array(named_struct('type', {_given_type(first)}, 'form', {first}), named_struct('type', concat('surname-', {_script(last)}), 'form', {last}),
      named_struct('type', 'domain', 'form', {domain}))"""
    n = f"({titles_in(entity)})"
    words = f"slice(split({entity}, ' '), {n} + 1, size(split({entity}, ' ')) - {n})"
    name = f"""transform({words}, (w, i) -> named_struct('type', CASE WHEN i = size({words}) - 1 AND (i > 0 OR {n} > 0) THEN concat('surname-', {_script('w')})
      ELSE {_given_type('lower(w)')} END, 'form', lower(w)))"""
    return f"""CASE {kind}
      WHEN 'email' THEN CASE WHEN regexp_like({local}, {_named_mail()}) THEN {tied} ELSE {one("'email'", f'lower({entity})')} END
      WHEN 'secret' THEN {one("'secret'", entity)}
      WHEN 'ip' THEN {one("'ip'", f"array_join(transform(split({entity}, '[.]'), x -> CAST(CAST(x AS INT) AS STRING)), '.')")}
      WHEN 'iban' THEN {one("'iban'", f"replace({entity}, ' ', '')")}
      WHEN 'card' THEN {one("'card'", digits)}
      WHEN 'ssn' THEN {one("'ssn'", digits)}
      WHEN 'phone' THEN {one("'phone'", digits)}
      ELSE {name}
    END"""


def _byte(i: str) -> str:
    """The i-th byte (from 0) of the stream ``s``, which repeats with a shift after 32."""
    return f"(CAST(conv(substr(s, 1 + 2 * CAST(({i}) % 32 AS INT), 2), 16, 10) AS INT) + 11 * CAST(({i}) / 32 AS INT))"


def _letters(word: str) -> str:
    """SQL: ``word`` with letters and digits redrawn in place, everything else kept."""
    def drawn(alphabet: str) -> str:
        return f"substr('{alphabet}', 1 + {_byte('i - 1')} % {len(alphabet)}, 1)"

    return f"""array_join(transform(sequence(1, length({word})), i -> CASE
      WHEN substr({word}, i, 1) RLIKE '[0-9]' THEN {drawn('0123456789')}
      WHEN substr({word}, i, 1) RLIKE '[a-f]' AND type = 'secret' THEN {drawn('abcdef')}
      WHEN substr({word}, i, 1) RLIKE '[A-Z]' THEN {drawn('ABCDEFGHIJKLMNOPQRSTUVWXYZ')}
      WHEN substr({word}, i, 1) RLIKE '[а-я]' THEN {drawn('абвгдежзиклмнопрстуфхцчшэюя')}
      WHEN substr({word}, i, 1) RLIKE '\\\\p{{L}}' THEN {drawn('abcdefghijklmnopqrstuvwxyz')}
      ELSE substr({word}, i, 1) END), '')"""


def luhn_sum(digits: str) -> str:
    """SQL: the check sum of a digit string; a multiple of 10 when its last digit fits."""
    return f"""aggregate(sequence(1, length({digits})), 0, (acc, i) -> acc + CASE WHEN i % 2 = 1 THEN CAST(substr({digits}, length({digits}) + 1 - i, 1) AS INT)
      ELSE CAST(substr('0246813579', 1 + CAST(substr({digits}, length({digits}) + 1 - i, 1) AS INT), 1) AS INT) END)"""


def mod97(form: str) -> str:
    """SQL: remainder by 97 of an IBAN moved into check order, letters as two digits."""
    turned = f"concat(substr({form}, 5), substr({form}, 1, 4))"
    return f"""aggregate(sequence(1, length({form})), 0, (acc, i) -> CASE WHEN substr({turned}, i, 1) RLIKE '[0-9]' THEN (acc * 10 + CAST(substr({turned}, i, 1) AS INT)) % 97
      ELSE (acc * 100 + ascii(substr({turned}, i, 1)) - 55) % 97 END)"""


def _pools() -> dict[str, tuple[int, int]]:
    """Per name type: words to draw from, and words drawn at nonce 0."""
    out = {f"surname-{k}": (len(v.split()), 3) for k, v in SYLLABLES.items()}
    for g in DRAWN:
        for k, v in SYLLABLES.items():
            out[f"given-{g}-{k}"] = (len(DRAWN[g][k].split()), 1) if k in DRAWN[g] else (len(v.split()), 2)
    return out


def first_nonce(name_type: str, forms: int) -> int:
    """The nonce to begin with, so that a type's names are drawn from 16 times as many."""
    if name_type not in (pools := _pools()):
        return 0
    words, drawn = pools[name_type]
    nonce = 0
    while words ** (drawn + nonce) < 16 * forms and nonce < ROUNDS // 2:
        nonce += 1
    # A few given names come as they are; where they run out they are joined.
    return nonce if forms > words // 2 or drawn > 1 else 0


def _draw(key: str) -> list[tuple[str, str]]:
    """(column, SQL) steps from (type, form, nonce) to surrogate ``drawn``."""
    def pick(words: str, at: str) -> str:
        names = words.split()
        return f"element_at(array({', '.join(map(_q, names))}), 1 + {_byte(at)} % {len(names)})"

    def given(gender: str, script: str) -> str:
        if script not in DRAWN[gender]:
            return f"initcap(array_join(transform(sequence(0, 1 + nonce), i -> {pick(SYLLABLES[script], 'i')}), ''))"
        words = DRAWN[gender][script]
        return f"concat({pick(words, '0')}, array_join(transform(sequence(0, nonce), i -> CASE WHEN i = 0 THEN '' ELSE concat('-', {pick(words, 'i')}) END), ''))"

    def surname(script: str) -> str:
        return f"initcap(array_join(transform(sequence(0, 2 + nonce), i -> {pick(SYLLABLES[script], 'i')}), ''))"

    body = "concat(substr(redrawn, 1, length(redrawn) - 1), '0')"
    card = f"concat(substr(redrawn, 1, length(redrawn) - 1), CAST((10 - ({luhn_sum(body)}) % 10) % 10 AS STRING))"
    iban = "concat(substr(form, 1, 2), '00', substr(redrawn, 5))"
    ip = f"""CASE WHEN nonce = 0 THEN concat('10.', {_byte('0')}, '.', {_byte('1')}, '.', {_byte('2')})
      WHEN nonce < {GROW} THEN concat(240 + {_byte('0')} % 15, '.', {_byte('1')}, '.', {_byte('2')}, '.', {_byte('3')})
      ELSE concat('2001:db8:', substr(s, 1, 4), ':', substr(s, 5, 4), ':', substr(s, 9, 4), '::', substr(s, 13, 4)) END"""
    # Digits beyond the ten of a national number are a country code and stay.
    code = "least(3, greatest(0, length(form) - 10))"
    prefix = "regexp_extract(form, '^(?:sk|pk|ghp|gho|xox[bp]|AKIA)[-_]?', 0)"
    names = " ".join(f"WHEN type = 'surname-{k}' THEN {surname(k)} " + " ".join(f"WHEN type = 'given-{g}-{k}' THEN {given(g, k)}" for g in DRAWN) for k in SYLLABLES)
    return [
        ("s", f"sha2(concat_ws('|', {_q(key)}, type, form, nonce), 256)"),
        ("grown", f"CASE WHEN type IN ('card', 'ssn', 'phone', 'iban') THEN concat(form, repeat('0', greatest(0, nonce - {GROW - 1}))) ELSE form END"),
        ("redrawn", f"CASE WHEN type IN ('card', 'ssn', 'phone', 'iban', 'secret') THEN {_letters('grown')} END"),
        (
            "drawn",
            f"""CASE
      WHEN type = 'email' THEN concat({_letters("substring_index(form, '@', 1)")}, '@m', substr(s, 41, 6), '.example.net')
      WHEN type = 'domain' THEN concat('n', substr(s, 41, 6 + nonce), '.example.net')
      WHEN type = 'ip' THEN {ip}
      WHEN type = 'card' THEN {card}
      WHEN type = 'iban' THEN concat(substr(form, 1, 2), lpad(CAST(98 - {mod97(iban)} AS STRING), 2, '0'), substr(redrawn, 5))
      WHEN type = 'ssn' THEN concat('9', substr(redrawn, 2))
      WHEN type = 'phone' THEN concat(substr(form, 1, {code}), substr(redrawn, 1 + {code}))
      WHEN type = 'secret' THEN concat({prefix}, substr(redrawn, 1 + length({prefix})))
      {names} END""",
        ),
    ]


def draw(forms: DataFrame, key: str) -> DataFrame:
    """Adds ``drawn`` to (type, form, nonce)."""
    for name, sql in _draw(key):
        forms = forms.withColumn(name, F.expr(sql))
    return forms.select("type", "form", "nonce", "drawn")


def surrogates(forms: DataFrame, key: str, scratch: Scratch) -> DataFrame:
    """(type, form, drawn) of distinct (type, form): no two equal within a type, none a form of the corpus."""
    forms = scratch.cut(forms, "forms")
    start = F.lit(0)
    for r in forms.groupBy("type").count().collect():  # a row a type
        if nonce := first_nonce(r["type"], r["count"]):
            start = F.when(F.col("type") == r["type"], nonce).otherwise(start)
    cur = scratch.cut(draw(forms.withColumn("nonce", start), key), "drawn")
    for _ in range(ROUNDS):
        first = F.row_number().over(Window.partitionBy("type", F.lower("drawn")).orderBy("nonce", "form"))
        taken = cur.select(F.col("type").alias("t"), F.lower("form").alias("f")).distinct()
        judged = cur.withColumn("turn", first).join(taken, (F.col("type") == F.col("t")) & (F.lower("drawn") == F.col("f")), "left")
        judged = scratch.cut(judged.select("type", "form", "nonce", "drawn", ((F.col("turn") > 1) | F.col("f").isNotNull()).alias("again")), "judged")
        if not judged.where("again").limit(1).count():
            scratch.drop(cur)
            return judged.select("type", "form", "drawn")
        fresh = draw(judged.where("again").select("type", "form", (F.col("nonce") + 1).alias("nonce")), key)
        nxt = scratch.cut(judged.where("NOT again").select("type", "form", "nonce", "drawn").unionByName(fresh), "drawn")
        scratch.drop(cur, judged)
        cur = nxt
    raise RuntimeError(f"surrogates still collide after {ROUNDS} rounds")


def _render() -> str:
    """SQL: entity ``e`` of type ``kind`` in its own format, from the array ``drawn`` of its parts' surrogates."""
    only = "drawn[0]"
    filled = f"""concat(array_join(transform(sequence(1, length(e)), i -> CASE WHEN substr(e, i, 1) RLIKE '[A-Z0-9]'
      THEN substr({only}, length(regexp_replace(substr(e, 1, i), '[^A-Z0-9]', '')), 1) ELSE substr(e, i, 1) END), ''),
      substr({only}, 1 + length(regexp_replace(e, '[^A-Z0-9]', ''))))"""
    pieces = "split(e, ' ')"
    n = f"({titles_in('e')})"
    cased = "CASE WHEN w = upper(w) AND w <> lower(w) THEN upper(d) WHEN w = lower(w) THEN lower(d) ELSE d END"
    name = f"array_join(transform({pieces}, (w, i) -> CASE WHEN i < {n} THEN w ELSE transform(array(drawn[i - {n}]), d -> {cased})[0] END), ' ')"
    gap = "regexp_extract(substring_index(e, '@', 1), '([._-])[^._-]*$', 1)"
    mail = f"CASE WHEN size(drawn) = 3 THEN concat(lower(drawn[0]), {gap}, lower(drawn[1]), '@', drawn[2]) ELSE {only} END"
    return f"CASE WHEN kind IN ('card', 'ssn', 'phone', 'iban') THEN {filled} WHEN kind = 'name' THEN {name} WHEN kind = 'email' THEN {mail} ELSE {only} END"


def count_column(columns: list[str]) -> str:
    """Name of the added count: n_entities, or the next name that no column has."""
    have, name = {c.lower() for c in columns}, "n_entities"
    while name in have:
        name = "n_entities_found" if name == "n_entities" else name + "_"
    return name


def replace_entities(docs: DataFrame, key: str, text_col: str = "text") -> DataFrame:
    """All columns of ``docs`` with entities replaced, and the number of them (``count_column``). ``key`` is the secret."""
    if not key:
        raise ValueError("surrogates need a key")
    scratch = Scratch(docs.sparkSession, "pii")
    # Rows travel as one struct, so that no column name can clash with a step's own.
    rows = docs.select(F.struct(*(F.col(f"`{c}`") for c in docs.columns)).alias("doc"), F.col(f"`{text_col}`").alias("text"))
    scanned = scratch.cut(rows.select("doc", entities("text").alias("found")), "scanned")
    text = F.col("doc").getField(text_col)
    some = scanned.where(F.size("found") > 0).withColumn("id", F.sha2(text, 256))
    pairs = some.select("id", F.explode(F.array_distinct("found")).alias("e")).distinct()
    seen = pairs.select("e").distinct().withColumn("kind", F.expr(kind_of("e"))).where("kind IS NOT NULL").withColumn("parts", F.expr(parts_of("kind", "e")))
    seen = scratch.cut(seen, "entities")
    forms = seen.select(F.explode("parts").alias("p")).select("p.type", "p.form").distinct()
    drawn = surrogates(forms, key, scratch)
    named = (
        seen.select("e", "kind", F.posexplode("parts").alias("at", "p"))
        .join(drawn, (F.col("p.type") == drawn["type"]) & (F.col("p.form") == drawn["form"]))
        .groupBy("e", "kind")
        .agg(F.expr("transform(array_sort(collect_list(struct(at, drawn))), x -> x.drawn)").alias("drawn"))
        .select("e", F.expr(_render()).alias("surrogate"))
    )
    maps = pairs.join(scratch.cut(named, "surrogates"), "e").groupBy("id").agg(F.map_from_entries(F.collect_list(F.struct("e", "surrogate"))).alias("map"))
    pieces = f"split(old, {_q(ANY)}, -1)"
    new = F.expr(f"CASE WHEN map IS NULL THEN old ELSE array_join(zip_with({pieces}, found, (a, b) -> concat(a, coalesce(element_at(map, b), b, ''))), '') END")
    n = F.expr("CASE WHEN map IS NULL THEN 0 ELSE size(filter(found, x -> element_at(map, x) IS NOT NULL)) END")
    done = some.join(maps, "id", "left").withColumn("old", text).select(F.col("doc").withField(f"`{text_col}`", new).alias("doc"), n.alias("n"))
    none = scanned.where(F.size("found") == 0).select("doc", F.lit(0).alias("n"))
    return none.unionByName(done).select("doc.*", F.col("n").alias(count_column(docs.columns)))
