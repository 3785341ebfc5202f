"""Operator 9: personal data replaced by keyed surrogates, in DataFrame functions only.

Entities are found by one expression over the whole text: e-mail addresses, phone,
card and social-security numbers, IP and MAC addresses, bank accounts, access keys
and secrets, and names after a title.  Numbers of a card's form are cards only if
their check digit is right.  A surrogate keeps its entity's form: an upper-case
Cyrillic letter becomes one, a digit a digit; separators, country codes, key
prefixes and the top-level domain stay; octets stay octets; a card number keeps a
right check digit.  Letters of any script stand for letters of their script and case.

The surrogate is a keyed permutation of all entities of one form: characters at
even and odd places shift in turn by amounts that the key and the other places
decide, four times.  It is a function of the entity alone, so the same entity has
the same surrogate everywhere without a table, and two entities never share one.
The domain of an address is permuted by itself and its local part under the
domain, so addresses of one domain stay together.

Names take surrogates from lists by script and, for first names, the gender that
the title gives, if it gives one; first and last names map apart, so ``Mr. A. Smith`` and ``Mr.
Smith`` still agree.  A list name is given to one real name only: collisions are
found by slot, the loser tries its next slot, and a name without one is permuted,
vowels among vowels and consonants among consonants, and takes an ending of its
list that no list name has, so it keeps script and gender.  The table has at most
as many rows as the lists.

Defined cases: a null text stays null with 0 entities; an empty text stays empty;
texts of any length are read whole; a text without entities is unchanged; repeated
rows each get their row; an empty table gives an empty result; ``replace`` keeps
every other column, and its two new columns are named by the caller.
"""

from __future__ import annotations

import itertools
import unicodedata
from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import documents

#: The key of the registered query; give your own.
KEY = "public example key"
ROUNDS = 4

# Titles and surrogate names by script and gender.
TITLES = {
    "m": ["Mister", "Mr", "Herr", "Monsieur", "Señor", "Sr", "Господин", "господин", "Г-н", "г-н"],
    "f": ["Missis", "Mrs", "Miss", "Ms", "Frau", "Madame", "Mme", "Mlle", "Señorita", "Señora", "Sra", "Srta", "Госпожа", "госпожа", "Г-жа", "г-жа"],
    "n": ["Doctor", "Dr", "Professor", "Prof", "Доктор", "Д-р", "д-р", "Профессор", "Проф"],
}
NAMES = {
    "latin m": "Adam Albert Anton Daniel David Edwin Felix Henry Hugo Jacob Julian Leo Martin Oscar Paul Peter Robert Simon Thomas Victor".split(),
    "latin f": "Alice Anna Clara Diana Elena Emma Eva Flora Helen Irene Julia Laura Lucia Maria Nina Olivia Rosa Sara Sofia Vera".split(),
    "latin n": "Alex Casey Charlie Dana Jamie Jordan Kim Morgan Noel Pat Robin Sam".split(),
    "latin last": "Adler Baker Bruno Castle Doran Ellis Fischer Garner Hobbs Keller Lambert Marlow Norton Palmer Quinn Rowan Sander Turner Vogel Weaver".split(),
    "cyrillic m": "Андрей Борис Виктор Глеб Денис Егор Иван Кирилл Максим Олег Павел Роман".split(),
    "cyrillic f": "Алла Вера Галина Дарья Елена Зоя Ирина Кира Мария Нина Ольга Софья".split(),
    "cyrillic n": "Валя Женя Саша Слава Шура Паша".split(),
    "cyrillic last": "Белов Волков Громов Дубов Зимин Козлов Лебедев Морозов Орлов Павлов Соколов Титов".split(),
}
# Ending by list of a name beyond the list; letters that stand for one another in it.
ENDINGS = {"latin m": "ius", "latin f": "ella", "latin n": "is", "latin last": "sen", "cyrillic m": "мир", "cyrillic f": "мила", "cyrillic n": "ко", "cyrillic last": "енко"}
SOUNDS = ("aeiouy", "bcdfghjklmnpqrstvwxz", "AEIOUY", "BCDFGHJKLMNPQRSTVWXZ", "аеиоуыэюя", "бвгджзйклмнпрстфхцчшщъь", "АЕИОУЫЭЮЯ", "БВГДЖЗЙКЛМНПРСТФХЦЧШЩЪЬ")
#: Runs of digits and letters that are permuted within themselves: first and last code point.
PLAIN_RUNS = ((0x30, 0x39), (0x41, 0x5A), (0x61, 0x7A))


def _alphabets() -> tuple[list[tuple[int, int, int]], list[str]]:
    """Letters and digits beyond ASCII: runs (first, last, step) of one script and category, and by category the letters in no run.

    Step 2 is for scripts whose upper-case and lower-case letters take turns.
    """
    members: dict[tuple[str, str], list[int]] = {}
    for code in itertools.chain(range(0x80, 0xD800), range(0xE000, 0x33480)):
        category = unicodedata.category(chr(code))
        if category[0] == "L" or category == "Nd":
            members.setdefault((unicodedata.name(chr(code), "").split(" ")[0], category), []).append(code)
    runs, alone = [], {}
    for (_, category), codes in sorted(members.items()):
        i = 0
        while i < len(codes):
            for step in (1, 2):
                j = i
                while j + 1 < len(codes) and codes[j + 1] - codes[j] == step:
                    j += 1
                if j > i:
                    break
            if j > i:
                runs.append((codes[i], codes[j], step))
            else:
                alone[category] = alone.get(category, "") + chr(codes[i])
            i = j + 1
    return runs, [letters for _, letters in sorted(alone.items()) if len(letters) > 1]


RUNS, ALONE = _alphabets()
_CODE_BITS = 21

_ALL_TITLES = sorted((t for group in TITLES.values() for t in group), key=len, reverse=True)
_TITLE = rf"(?<![\p{{L}}\p{{N}}])(?:{'|'.join(_ALL_TITLES)})(?![\p{{L}}\p{{N}}])"
_OCTET = r"(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])"
#: Kinds in order of preference where several begin at one place.
KINDS = {
    "email": r"(?<![\p{L}\p{N}._%+\-])[\p{L}\p{N}._%+\-]++@[\p{L}\p{N}\-]++(?:\.[\p{L}\p{N}\-]++)*\.\p{L}{2,}+(?![\p{L}\p{N}])",
    "secret": r"(?<![\p{L}\p{N}_])(?i:password|passwd|pwd|token|secret|api[_-]?key|access[_-]?key)\s{0,3}[=:]\s{0,3}[\"']?[\p{L}\p{N}+/_\-]{8,}+",
    "key": r"(?<![\p{L}\p{N}])(?:AKIA[A-Z0-9]{16}|(?:sk|pk)_(?:live|test)_[A-Za-z0-9]{16,64}|gh[pousr]_[A-Za-z0-9]{36})(?![\p{L}\p{N}])",
    "hex": r"(?<![\p{L}\p{N}])(?:[0-9a-f]{32,128}|[0-9A-F]{32,128})(?![\p{L}\p{N}])",
    "mac": r"(?<![\p{L}\p{N}:])[0-9A-Fa-f]{2}(?::[0-9A-Fa-f]{2}){5}(?![\p{L}\p{N}:])",
    "ip": rf"(?<![\p{{L}}\p{{N}}.]){_OCTET}(?:\.{_OCTET}){{3}}(?![\p{{L}}\p{{N}}]|\.[0-9])",
    "iban": r"(?<![\p{L}\p{N}])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![\p{L}\p{N}])",
    "ssn": r"(?<![\p{L}\p{N}\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![\p{L}\p{N}]|-[0-9])",
    "card": r"(?<![\p{L}\p{N}])[0-9](?:[ \-]?[0-9]){12,18}(?![\p{L}\p{N}]|-[0-9])",
    "phone": r"(?<![\p{L}\p{N}])(?:\+[0-9]{1,3}[ .\-]?)?(?:\([0-9]{2,4}\)[ .\-]?|[0-9]{2,4}[ .\-])[0-9]{3,4}[ .\-][0-9]{3,4}(?![\p{L}\p{N}]|-[0-9])|(?<![\p{L}\p{N}])\+[0-9]{1,3}(?:[ .\-]?[0-9]{2,4}){2,5}(?![\p{L}\p{N}])",
    "name": rf"{_TITLE}\.?\s{{1,3}}\p{{Lu}}[\p{{L}}'’]++(?:[ \-]\p{{Lu}}[\p{{L}}'’]++){{0,2}}",
}
PATTERN = "|".join(f"(?:{p})" for p in KINDS.values())
#: What a text has that holds any entity: a cheap test before the expression above.
#: Secrets and MAC addresses have a sign of their own; keys and hexadecimal runs can be letters alone.
_FIRST = "".join(sorted({t[0] for t in _ALL_TITLES}))
HINT = rf"[@0-9=:]|AKIA[A-Z]|[sp]k_(?:live|test)_|gh[pousr]_|[a-f]{{32}}|[A-F]{{32}}|(?=[{_FIRST}]){_TITLE}"


def _number(*parts: Column) -> Column:
    """A keyed number of 60 bits."""
    return F.conv(F.substring(F.sha2(F.concat_ws("\x1f", *parts), 256), 1, 15), 16, 10).cast("long")


def _unit(low: Column, size: Column, place: Column, step: Column | int = 1) -> Column:
    step = F.lit(step) if isinstance(step, int) else step
    return F.struct(low.cast("int").alias("low"), size.cast("int").alias("size"), place.cast("int").alias("place"), step.cast("int").alias("step"))


def _beyond(c: Column, code: Column) -> Column:
    """The unit of a character beyond ASCII; itself alone if it is no letter or digit."""
    packed = ",".join(str((step << _CODE_BITS | last) << _CODE_BITS | first) for first, last, step in RUNS)
    mask = F.lit((1 << _CODE_BITS) - 1)
    first, last = (lambda r: r.bitwiseAND(mask)), (lambda r: F.shiftright(r, _CODE_BITS).bitwiseAND(mask))
    step = lambda r: F.shiftright(r, 2 * _CODE_BITS)
    holds = F.filter(F.split(F.lit(packed), ",").cast("array<bigint>"), lambda r: (first(r) <= code) & (code <= last(r)) & (F.pmod(code - first(r), step(r)) == 0))
    run = F.transform(holds, lambda r: _unit(first(r), (last(r) - first(r)) / step(r) + 1, (code - first(r)) / step(r), step(r)))
    unit = F.coalesce(F.get(run, F.lit(0)), _unit(code, F.lit(1), F.lit(0)))
    for k, letters in enumerate(ALONE):
        place = F.instr(F.lit(letters), c) - 1
        unit = F.when(place >= 0, _unit(F.lit(_FIRST_ALONE - k), F.lit(len(letters)), place)).otherwise(unit)
    return unit


#: ``low`` of units of no run: hexadecimal digits, letters of ``SOUNDS``, letters of ``ALONE``.
_HEX, _FIRST_SOUND = -1, -2
_FIRST_ALONE = _FIRST_SOUND - len(SOUNDS)


def _units(text: Column, hexadecimal: Column, sounds: bool = False) -> Column:
    """Characters as (first code point of the run, its size, place in it, step of the run); size 1 is fixed."""
    lit = F.lit

    def one(c: Column) -> Column:
        code = F.ascii(c)
        unit = _unit(code, lit(1), lit(0))
        for low, high in reversed(PLAIN_RUNS):
            unit = F.when(code.between(low, high), _unit(lit(low), lit(high - low + 1), code - low)).otherwise(unit)
        unit = F.when(code >= 128, _beyond(c, code)).otherwise(unit)
        for k, letters in enumerate(SOUNDS if sounds else ()):
            place = F.instr(lit(letters), c) - 1
            unit = F.when(place >= 0, _unit(lit(_FIRST_SOUND - k), lit(len(letters)), place)).otherwise(unit)
        place = F.instr(lit("0123456789abcdef"), c) - 1
        return F.when(hexadecimal & (place >= 0), _unit(lit(_HEX), lit(16), place)).otherwise(unit)

    return F.transform(F.split(text, ""), one)


def _shuffle(units: Column, key: Column, tweak: Column) -> Column:
    """The permutation: in round r places of r's parity shift by amounts that the others, key and tweak decide."""

    def one_round(held: Column, r: Column) -> Column:
        def shift(u: Column, i: Column) -> Column:
            others = F.array_join(F.transform(F.filter(held, lambda x, k: F.pmod(k + r, F.lit(2)) == 1), lambda x: x["place"].cast("string")), ",")
            moved = F.pmod(u["place"] + _number(key, tweak, r.cast("string"), i.cast("string"), others), u["size"].cast("long"))
            return F.when((F.pmod(i + r, F.lit(2)) == 0) & (u["size"] > 1), _unit(u["low"], u["size"], moved, u["step"])).otherwise(u)

        return F.transform(held, shift)

    return F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), units, one_round)


def _text(units: Column) -> Column:
    def one(u: Column) -> Column:
        code = F.unhex(F.lpad(F.hex((u["low"] + u["place"] * u["step"]).cast("long")), 8, "0"))
        out = F.decode(code, "UTF-32")
        for k, letters in enumerate(("0123456789abcdef", *SOUNDS, *ALONE)):
            out = F.when(u["low"] == _HEX - k, F.lit(letters).substr(u["place"] + 1, F.lit(1))).otherwise(out)
        return F.when(u["low"] >= 0, F.decode(code, "UTF-32")).otherwise(out)

    return F.array_join(F.transform(units, one), "")


def permuted(text: Column, key: Column, tweak: Column, keep: Column | None = None, hexadecimal: Column | None = None, sounds: bool = False) -> Column:
    """A text of the same form; its first ``keep`` characters stay."""
    units = _units(text, F.lit(False) if hexadecimal is None else hexadecimal, sounds)
    if keep is not None:
        units = F.transform(units, lambda u, i: F.when(i < keep, _unit(u["low"] + u["place"] * u["step"], F.lit(1), F.lit(0))).otherwise(u))
    return _text(_shuffle(units, key, tweak))


def _is_hex(text: Column) -> Column:
    return text.rlike("^[0-9a-f]+$") & text.rlike("[0-9]")


def _email(e: Column, key: Column) -> Column:
    domain, local = F.substring_index(e, "@", -1), F.substring_index(e, "@", 1)
    last = F.substring_index(domain, ".", -1)
    front = F.substring(domain, F.lit(1), F.length(domain) - F.length(last) - 1)
    return F.concat(permuted(local, key, F.concat(F.lit("local"), F.lower(domain))), F.lit("@"), permuted(front, key, F.lit("domain")), F.lit("."), last)


def _ip(e: Column, key: Column) -> Column:
    octets = F.transform(F.split(e, r"\."), lambda o: _unit(F.lit(0), F.lit(256), o.cast("int")))
    return F.array_join(F.transform(_shuffle(octets, key, F.lit("ip")), lambda u: u["place"].cast("string")), ".")


def _check_sum(digits: Column) -> Column:
    """Luhn sum, by 10, of the digits before the check digit."""
    doubled = F.transform(F.split(F.reverse(digits), ""), lambda d, i: F.when(F.pmod(i, F.lit(2)) == 0, d.cast("int") * 2 - F.when(d.cast("int") > 4, 9).otherwise(0)).otherwise(d.cast("int")))
    return F.pmod(F.aggregate(doubled, F.lit(0), lambda a, d: a + d), F.lit(10))


def _card(e: Column, key: Column) -> Column:
    body, last = F.substring(e, F.lit(1), F.length(e) - 1), F.substring(e, -1, 1).cast("int")
    new = permuted(body, key, F.lit("card"))
    plain = [F.regexp_replace(x, "[^0-9]", "") for x in (body, new)]
    return F.concat(new, F.pmod(last + _check_sum(plain[0]) - _check_sum(plain[1]), F.lit(10)).cast("string"))


def is_entity(found: Column) -> Column:
    """Whether what the expression found is one: a card's check digit must be right."""
    digits = F.regexp_replace(found, "[^0-9]", "")
    right = F.pmod(F.substring(digits, -1, 1).cast("int") + _check_sum(F.substring(digits, F.lit(1), F.length(digits) - 1)), F.lit(10)) == 0
    return ~found.rlike(rf"^(?:{KINDS['card']})$") | right


def _script(word: Column) -> Column:
    return F.when(word.rlike(r"^\p{IsCyrillic}"), "cyrillic").otherwise("latin")


def _gender(entity: Column) -> Column:
    return F.when(entity.rlike(rf"^(?:{'|'.join(TITLES['f'])})(?!\p{{L}})"), "f").when(entity.rlike(rf"^(?:{'|'.join(TITLES['n'])})(?!\p{{L}})"), "n").otherwise("m")


def _name_parts(entity: Column) -> Column:
    """Words of a name after its title, each with the list it belongs to."""
    words = F.split(F.regexp_replace(entity, rf"^{_TITLE}\.?\s{{1,3}}", ""), "[ \\-]")
    return F.transform(words, lambda w, i: F.struct(F.concat_ws(" ", _script(w), F.when(i == F.size(words) - 1, "last").otherwise(_gender(entity))).alias("list"), w.alias("word")))


def _name(entity: Column, key: Column, table: Column) -> Column:
    endings = F.create_map(*[F.lit(x) for pair in ENDINGS.items() for x in pair])

    def one(part: Column) -> Column:
        known = F.element_at(table, F.concat_ws(":", part["list"], part["word"]))
        word, ending = part["word"], F.element_at(endings, part["list"])
        ending = F.when(F.upper(word) == word, F.upper(ending)).otherwise(ending)
        # a name in another script has no list of its own and takes no ending
        ending = F.when(word.rlike(r"^[\p{IsLatin}\p{IsCyrillic}]"), ending).otherwise("")
        return F.coalesce(known, F.concat(permuted(word, key, F.lit("name"), sounds=True), ending))

    title = F.regexp_extract(entity, rf"^({_TITLE}\.?\s{{1,3}})", 1)
    joints = F.regexp_extract_all(F.regexp_replace(entity, rf"^{_TITLE}\.?\s{{1,3}}", ""), F.lit("[ \\-]"), 0)
    names = F.zip_with(F.transform(_name_parts(entity), one), F.array_append(joints, F.lit("")), lambda n, j: F.concat(n, F.coalesce(j, F.lit(""))))
    return F.concat(title, F.array_join(names, ""))


def kind_of(entity: Column) -> Column:
    """The first kind whose expression matches all of the entity."""
    out = F.lit("phone")
    for kind, pattern in reversed(KINDS.items()):
        out = F.when(entity.rlike(rf"^(?:{pattern})$"), kind).otherwise(out)
    return out


def surrogate(entity: Column, key: Column, table: Column) -> Column:
    kind = kind_of(entity)
    value = F.regexp_extract(entity, r"([\p{L}\p{N}+/_\-]{8,})$", 1)
    label = F.substring(entity, F.lit(1), F.length(entity) - F.length(value))
    prefix = F.length(F.regexp_extract(entity, r"^(AKIA|(?:sk|pk)_(?:live|test)_|gh[pousr]_)", 1))
    code = F.length(F.regexp_extract(entity, r"^(\+[0-9]{1,3}(?=[ .\-(])|)", 1))
    return (
        F.when(kind == "email", _email(entity, key))
        .when(kind == "secret", F.concat(label, permuted(value, key, F.lit("secret"), hexadecimal=_is_hex(value))))
        .when(kind == "key", permuted(entity, key, F.lit("key"), keep=prefix))
        .when(kind == "ip", _ip(entity, key))
        .when(kind == "card", _card(entity, key))
        .when(kind == "name", _name(entity, key, table))
        .when(kind == "iban", permuted(entity, key, F.lit("iban"), keep=F.lit(2)))
        .when(kind.isin("hex", "mac"), permuted(entity, key, kind, hexadecimal=~entity.rlike("[A-F]")))
        .otherwise(permuted(entity, key, kind, keep=F.when(kind == "phone", code).otherwise(0)))
    )


def entities(text: Column) -> Column:
    """All that the expression finds in a text, in order; an empty array for most texts after the cheap test."""
    found = F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0))
    return F.when(text.rlike(HINT), found).otherwise(F.array().cast("array<string>"))


def name_table(docs: DataFrame, key: str, text_col: str = "text", tries: int = 3) -> dict[str, str]:
    """``list:word`` to surrogate for the names that got a list name; at most one row a list name."""
    words = docs.where(F.col(text_col).rlike(_TITLE)).select(F.explode(F.filter(entities(F.col(text_col)), lambda e: kind_of(e) == "name")).alias("e"))
    words = words.select(F.inline(_name_parts(F.col("e")))).distinct()
    given: dict[str, str] = {}
    for attempt in range(tries):
        size = F.lit(0)
        for name, group in NAMES.items():
            size = F.when(F.col("list") == name, len(group)).otherwise(size)
        open_words = words.where(~F.concat_ws(":", "list", "word").isin(list(given))) if given else words
        slot = F.pmod(_number(F.lit(key), F.col("list"), F.col("word"), F.lit(str(attempt))), size)
        winners = open_words.groupBy("list", slot.alias("slot")).agg(F.min("word").alias("word")).collect()  # one row a list name at most
        taken = {(k.split(":")[0], v) for k, v in given.items()}
        for row in winners:
            name = NAMES[row["list"]][row["slot"]]
            if (row["list"], name) not in taken:
                given[f"{row['list']}:{row['word']}"] = name
        if not winners:
            break
    return given


def replace(docs: DataFrame, key: str = KEY, text_col: str = "text", out_col: str = "text", count_col: str | None = None, names: dict[str, str] | None = None) -> DataFrame:
    """``docs`` with entities replaced in ``out_col`` and, if asked for, their number in ``count_col``."""
    given = name_table(docs, key, text_col) if names is None else names
    table = F.create_map(*[F.lit(x) for pair in given.items() for x in pair]) if given else F.create_map().cast("map<string,string>")
    text, secret = F.col(text_col), F.lit(key)
    pieces = F.split(text, PATTERN, -1)
    new = F.transform(entities(text), lambda e: F.when(is_entity(e), surrogate(e, secret, table)).otherwise(e))
    joined = F.array_join(F.zip_with(pieces, F.array_append(new, F.lit("")), lambda p, e: F.concat(p, e)), "")
    out = F.when(text.rlike(HINT), joined).otherwise(text)
    if count_col is not None:
        docs = docs.withColumn(count_col, F.coalesce(F.size(F.filter(entities(text), is_entity)), F.lit(0)).cast("long"))
    return docs.withColumn(out_col, out)


def collisions(docs: DataFrame, key: str = KEY, text_col: str = "text") -> DataFrame:
    """Audit: surrogates that two different entities of a kind share, with the entities; empty if all is well."""
    given = name_table(docs, key, text_col)
    table = F.create_map(*[F.lit(x) for pair in given.items() for x in pair]) if given else F.create_map().cast("map<string,string>")
    found = docs.select(F.explode(F.filter(entities(F.col(text_col)), is_entity)).alias("entity")).distinct()
    found = found.select("entity", kind_of(F.col("entity")).alias("kind"), surrogate(F.col("entity"), F.lit(key), table).alias("surrogate"))
    return found.groupBy("kind", "surrogate").agg(F.count(F.lit(1)).alias("n"), F.min("entity").alias("first"), F.max("entity").alias("last")).where("n > 1")


def op9_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return replace(docs, count_col="n_entities").select("doc_id", "text", "n_entities")


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {"op9_pii_surrogates": op9_pii_surrogates}
ORACLE_SQL: dict[str, str] = {}
