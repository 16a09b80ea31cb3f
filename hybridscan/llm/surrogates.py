"""Keyed surrogates for personal data, in DataFrame operations only.

Detected entities are replaced in place by a keyed permutation of their own shape: digits become
digits, letters letters of the same block and case, in names vowels vowels, octets octets; a card
number keeps the validity of its check digit, a phone number its country code, a title the gender of
the given name after it.  A permutation gives different values different surrogates and the same
value the same one, so coreference needs no table: it works on a canonical form, so that a card
number with spaces, dashes or nothing, an address in any capitals and a family name after any title
have one surrogate each.  No permutation has a fixed point.  All distinct values of the corpus are
still checked for surrogates that meet, and the round is part of the key until none do.
"""

from __future__ import annotations

import unicodedata

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import materialise

#: First and last code points of the blocks whose letters stand for one another, case by case.
BLOCKS = [(0x30, 0x39), (0x41, 0x7A), (0xC0, 0xFF), (0x100, 0x17F), (0x386, 0x3CE), (0x400, 0x45F), (0x490, 0x491), (0x531, 0x588)]
ALPHABETS = [found for lo, hi in BLOCKS for kind in ("Nd", "Ll", "Lu") if len(found := "".join(c for c in map(chr, range(lo, hi + 1)) if unicodedata.category(c) == kind)) > 1]
#: Vowels, which in names stand for vowels.
VOWELS = "aeiouàáâãäåèéêëìíîïòóôõöùúûüаеиоуыэюяёіїєαεηιουωάέήίόύώ"
#: Given names by gender and script, a prime number of each.
NAMES = {
    ("male", "latin"): ["Adam", "Bruno", "Carl", "David", "Eric", "Felix", "George", "Hugo", "Ivan", "John", "Karl", "Louis", "Peter"],
    ("female", "latin"): ["Alice", "Berta", "Clara", "Diana", "Emma", "Flora", "Greta", "Helen", "Irene", "Julia", "Laura", "Maria", "Nora"],
    ("male", "cyrillic"): ["Алексей", "Борис", "Виктор", "Денис", "Игорь", "Николай", "Павел"],
    ("female", "cyrillic"): ["Алина", "Вера", "Дарья", "Елена", "Ирина", "Нина", "Ольга"],
    ("male", "greek"): ["Αλέξανδρος", "Γιώργος", "Δημήτρης", "Νίκος", "Πέτρος"],
    ("female", "greek"): ["Άννα", "Δήμητρα", "Ελένη", "Μαρία", "Σοφία"],
}
MALE = ["Mr", "Sir", "Herr", "Señor", "Monsieur", "Господин", "Κύριος"]
FEMALE = ["Mrs", "Ms", "Miss", "Madam", "Frau", "Señora", "Señorita", "Madame", "Mme", "Госпожа", "Κυρία"]
_TITLE = "|".join(sorted(MALE + FEMALE + ["Dr", "Prof"], key=len, reverse=True))
_GIVEN = "|".join(sorted({n for names in NAMES.values() for n in names}, key=lambda n: (-len(n), n)))
_WORD = r"\p{Lu}\p{Ll}+"
_START, _STOP = r"(?<![\p{L}\p{N}._%+\-])", r"(?![\p{L}\p{N}])"
PATTERNS = {
    # No group is repeated without a bound: the matcher's stack would grow with the text.
    "email": r"[A-Za-z0-9._%+\-]++@(?![.\-])[A-Za-z0-9.\-]*[A-Za-z0-9\-]\.[A-Za-z]{2,}",
    "phone": r"(?:\+[0-9]{1,3}[ .\-]?)?\([0-9]{2,4}\)[ .\-]?[0-9]{3,4}[ .\-]?[0-9]{3,4}|\+[0-9]{1,3}(?:[ .\-]?[0-9]{2,4}){2,4}|[0-9]{3}[.\-][0-9]{3}[.\-][0-9]{4}",
    "ip": r"(?:[0-9]{1,3}\.){3}[0-9]{1,3}(?!\.?[0-9])",
    "ssn": r"[0-9]{3}-[0-9]{2}-[0-9]{4}",
    "card": r"[0-9](?:[ \-]?[0-9]){12,18}",
    "iban": r"[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?",
    "secret": r"(?=[A-Za-z_\-]*+[0-9])[A-Za-z0-9][A-Za-z0-9_\-]{15,}+",
    "name": rf"(?=\p{{Lu}})(?:(?:{_TITLE})\.? {_WORD}(?: {_WORD})?|(?:{_GIVEN}) {_WORD})",
}
ENTITY = "(?:" + "|".join(rf"(?:{'(?<![0-9.])' if k in ('ip',) else _START}(?:{v}){_STOP})" for k, v in PATTERNS.items()) + ")"
SEPARATOR = r"[ .()\-]"
HINT = rf"[0-9@]|(?=\p{{Lu}})(?:(?:{_TITLE})[. ]|(?:{_GIVEN}) \p{{Lu}})"
ROUNDS = 8
BLOCK = 64


def kind_of(value: Column) -> Column:
    found = F
    for kind, pattern in PATTERNS.items():
        found = found.when(value.rlike(f"^(?:{pattern})$"), F.lit(kind))
    return found.otherwise(F.lit("secret"))


def _number(*parts: Column | str) -> Column:
    """A keyed number below 2^44 from the parts."""
    return F.conv(F.substring(F.sha2(F.concat_ws("\x1f", *[F.lit(p) if isinstance(p, str) else p for p in parts]), 256), 1, 11), 16, 10).cast("long")


def _let(value: Column, body) -> Column:
    """body(value) with value evaluated once."""
    return F.transform(F.array(value), body)[0]


_HEX = "0123456789abcdef"
_SPLIT = [part for a in ALPHABETS for vowel in (True, False) if (part := "".join(c for c in a if (c.lower() in VOWELS) == vowel))]
#: Alphabets by scheme: plain values, lower-case hexadecimal ones, names (vowels apart).
SCHEMES = {"plain": ALPHABETS, "hex": [_HEX], "name": [p for p in _SPLIT if len(p) > 1]}
_TEXT = {k: "".join(v) for k, v in SCHEMES.items()}
_ALL = "".join(_TEXT.values())
_RUNS = [a for v in SCHEMES.values() for a in v]
#: The size and the start of every character's alphabet, each as a character: one literal, not one for each entry.
_SIZE = "".join(chr(256 + len(a)) for a in _RUNS for _ in a)
_START_OF = "".join(chr(256 + sum(map(len, _RUNS[:k]))) for k, a in enumerate(_RUNS) for _ in a)


def _place(ch: Column, scheme: str) -> Column:
    """Where ch stands in all alphabets, from 1; 0: nowhere in this scheme's."""
    before = sum(len(_TEXT[k]) for k in list(SCHEMES)[: list(SCHEMES).index(scheme)])
    at = F.instr(F.lit(_TEXT[scheme]), ch)
    return F.when(at > 0, at + before).otherwise(F.lit(0))


def _shifted(ch: Column, by: Column, scheme: str, moved: bool = False) -> Column:
    """ch moved on in its alphabet; moved: never by nothing."""

    def placed(at: Column) -> Column:
        number = lambda text: F.ascii(F.substring(F.lit(text), at, F.lit(1))) - 256

        def moved_on(run: Column) -> Column:
            n, start = run["n"], run["start"]
            to = F.pmod(at - 1 - start + (F.pmod(by, n - 1) + 1 if moved else by), n) + start + 1
            return F.substring(F.lit(_ALL), to.cast("int"), F.lit(1))

        return F.when(at > 0, _let(F.struct(number(_SIZE).alias("n"), number(_START_OF).alias("start")), moved_on)).otherwise(ch)

    return _let(_place(ch, scheme), placed)


def permuted(value: Column, scheme: str, key: str, *tweak: Column | str) -> Column:
    """A keyed permutation of the strings of value's shape without fixed points, if its last character is in the scheme.

    The last character is moved by what stands before it; the others, in order, by that new last
    character and by those already moved.  Both steps can be undone, so different values stay apart.
    """
    head, last = F.substring(value, F.lit(1), F.length(value) - 1), F.substring(value, F.length(value), F.lit(1))

    def led(new: Column) -> Column:
        chars = F.split(head, "")
        moved = F.aggregate(chars, F.lit(""), lambda done, ch: F.concat(done, _shifted(ch, _number(key, *tweak, new, done), scheme)))
        return F.concat(moved, new)

    return F.when(F.length(value) > 0, _let(_shifted(last, _number(key, *tweak, head), scheme, True), led)).otherwise(value)


def _put_back(template: Column, new: Column) -> Column:
    """The characters of new at the template's characters other than separators."""
    start = F.struct(F.lit("").alias("s"), F.lit(1).alias("k"))

    def step(state: Column, ch: Column) -> Column:
        kept = ch.rlike(SEPARATOR)
        return F.struct(F.concat(state["s"], F.when(kept, ch).otherwise(F.substring(new, state["k"], F.lit(1)))).alias("s"), (state["k"] + F.when(kept, 0).otherwise(1)).cast("int").alias("k"))

    return F.aggregate(F.split(template, ""), start, step)["s"]


def _cased(template: Column, new: Column) -> Column:
    """new in capitals where the template is."""
    chars = F.zip_with(F.split(template, ""), F.split(new, ""), lambda old, ch: F.when(old.rlike("[A-Z]"), F.upper(ch)).otherwise(ch))
    return F.array_join(chars, "")


def _check_digit(digits: Column) -> Column:
    """Luhn's digit for the digits before it."""

    def doubled(d: Column, i: Column) -> Column:
        n = d.cast("int") * F.when(i % 2 == 0, 2).otherwise(1)
        return n - F.when(n > 9, 9).otherwise(0)

    chars = F.transform(F.sequence(F.lit(1), F.length(digits)), lambda i: F.substring(F.reverse(digits), i, F.lit(1)))
    return F.pmod(-F.aggregate(F.transform(chars, doubled), F.lit(0), lambda a, b: a + b), F.lit(10))


def _ip(value: Column, key: str, round_: str) -> Column:
    """An odd multiple plus an odd number, modulo 2^32: a permutation of the addresses without fixed points."""
    octets = F.split(value, r"\.")
    whole = F.aggregate(octets, F.lit(0).cast("long"), lambda n, o: n * 256 + o.cast("long"))
    odd = lambda tag: F.shiftright(_number(key, tag, round_), 14).bitwiseOR(F.lit(1))
    new = F.pmod(whole * odd("times") + odd("plus"), F.lit(1 << 32))
    return F.transform(F.array(new), lambda n: F.concat_ws(".", *[F.shiftright(n, k).bitwiseAND(F.lit(255)).cast("string") for k in (24, 16, 8, 0)]))[0]


def _word(word: Column, key: str, round_: str, what: str) -> Column:
    """One word of a name, of the same script, case and pattern of vowels; of a script without an alphabet here: keyed letters."""
    letters = F.translate(F.substring(F.sha2(F.concat_ws("\x1f", F.lit(key), F.lit(what), F.lit(round_), word), 256), 1, 10), "0123456789", "ghijklmnop")
    exotic = _place(F.substring(word, F.length(word), F.lit(1)), "name") == 0
    return F.when(exotic, F.initcap(letters)).otherwise(permuted(word, "name", key, "name", what, round_))


def _name(value: Column, key: str, round_: str) -> Column:
    """Title kept; a listed given name becomes one of its gender and script; a family name is replaced alike after any title or given name."""
    front = F.regexp_extract(value, rf"^((?:{_TITLE})\.? )", 1)

    def of(words: Column) -> Column:
        title, given = F.regexp_replace(front, r"[. ]", ""), words[0]
        listed = F
        for (gender, script), names in NAMES.items():
            fits = F.array_contains(F.lit(names), given) & ~title.isin(FEMALE if gender == "male" else MALE)
            by = F.pmod(_number(key, gender, script, round_), F.lit(len(names) - 1)) + 1
            listed = listed.when(fits, F.get(F.lit(names), F.pmod(F.array_position(F.lit(names), given) - 1 + by, F.lit(len(names))).cast("int")))
        alone = F.size(words) == 1
        first = listed.when(alone, _word(given, key, round_, "family")).otherwise(_word(given, key, round_, "given"))
        return F.concat(front, first, F.when(alone, F.lit("")).otherwise(F.concat(F.lit(" "), _word(F.get(words, F.lit(1)), key, round_, "family"))))

    return _let(F.split(F.substring(value, F.length(front) + 1, F.length(value)), " "), of)


def _parts(value: Column, kind: Column) -> Column:
    """What of a value stays in front, what is permuted, and what stays behind."""
    domain, country = F.substring_index(value, "@", -1), F.regexp_extract(value, r"^(\+[0-9]{1,3}(?=[ .(\-]))", 1)
    part = lambda front, body, back="": F.struct(*[(F.lit(x) if isinstance(x, str) else x).alias(n) for n, x in (("front", front), ("body", body), ("back", back))])
    tail = F.when(F.lower(domain).rlike(r"(?:^|\.)example\.(?:com|net|org)$"), F.concat(F.lit("@"), domain)).otherwise(F.concat(F.lit("."), F.substring_index(domain, ".", -1)))
    return (
        F.when(kind == "email", part("", F.substring(value, F.lit(1), F.length(value) - F.length(tail)), tail))
        .when(kind == "phone", part(country, F.substring(value, F.length(country) + 1, F.length(value))))
        .when(kind == "card", part("", F.substring(value, F.lit(1), F.length(value) - 1), F.substring(value, F.length(value), F.lit(1))))
        .when(value.startswith("AKIA"), part("AKIA", F.substring(value, F.lit(5), F.length(value))))
        .otherwise(part("", value))
    )


def surrogate(value: Column, key: str, round_: int = 0) -> Column:
    """The replacement of one detected value, never the value itself.

    What is permuted is the value's canonical form: numbers and account codes without separators, addresses in lower case.
    The found separators and capitals are put back, so the same entity is replaced alike in every format.
    """
    r = str(round_)

    def whole(kind: Column, p: Column) -> Column:
        bare = kind.isin("phone", "card", "ssn", "iban")

        def of_body(body: Column) -> Column:
            hexadecimal = (kind == "secret") & value.rlike("^[0-9a-f]+$")
            tweak = [kind, r, F.lower(p["front"]), F.when(kind == "card", F.lit("")).otherwise(F.lower(p["back"]))]
            # In blocks, each a permutation: the work grows with the length and not its square.
            blocks = F.regexp_extract_all(body, F.lit(f"((?s).{{1,{BLOCK}}})"), F.lit(1))
            new = F.transform(blocks, lambda b, i: F.when(hexadecimal, permuted(b, "hex", key, *tweak, i.cast("string"))).otherwise(permuted(b, "plain", key, *tweak, i.cast("string"))))

            def joined(n: Column) -> Column:
                check = F.pmod(p["back"].try_cast("int") - _check_digit(body) + _check_digit(n), F.lit(10)).cast("string")
                shown = F.when(bare, _put_back(p["body"], n)).when(kind == "email", _cased(p["body"], n)).otherwise(n)
                return F.concat(p["front"], shown, F.when(kind == "card", check).otherwise(p["back"]))

            return _let(F.array_join(new, ""), joined)

        return _let(F.when(bare, F.regexp_replace(p["body"], SEPARATOR, "")).when(kind == "email", F.lower(p["body"])).otherwise(p["body"]), of_body)

    def of(kind: Column) -> Column:
        plain_ip = (kind == "ip") & value.rlike(r"^(?:(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])(?:\.|$)){4}$")
        return F.when(plain_ip, _ip(value, key, r)).when(kind == "name", _name(value, key, r)).otherwise(_let(_parts(value, kind), lambda p: whole(kind, p)))

    return _let(kind_of(value), of)


def found_in(text: Column) -> Column:
    """The entities of a text in order; none for null."""
    none = F.array().cast("array<string>")
    return F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(f"({ENTITY})"), F.lit(1))).otherwise(none)


def entity_map(docs: DataFrame, key: str, round_: int = 0) -> DataFrame:
    """(kind, value, surrogate, n): every distinct value of the corpus."""
    values = docs.select(F.explode(found_in(F.col("text"))).alias("value")).groupBy("value").agg(F.count("*").alias("n"))
    return values.select(kind_of(F.col("value")).alias("kind"), "value", surrogate(F.col("value"), key, round_).alias("surrogate"), "n")


def collisions(mapped: DataFrame) -> DataFrame:
    """Surrogates that stand for more than one value or for themselves."""
    return mapped.groupBy("surrogate").agg(F.count("*").alias("values"), F.max(F.col("surrogate") == F.col("value")).alias("same")).filter("values > 1 or same")


def real_values(mapped: DataFrame) -> DataFrame:
    """Surrogates that are values of the corpus themselves, a report: a dense kind (listed names, short numbers) can't avoid them, and they keep values apart all the same."""
    return mapped.join(mapped.select(F.col("value").alias("surrogate")), "surrogate", "left_semi")


def settled_round(docs: DataFrame, key: str) -> int:
    """The first round whose surrogates keep all distinct values apart; should none of ROUNDS, the one with the fewest that meet."""
    values = materialise(docs.select(F.explode(found_in(F.col("text"))).alias("value")).distinct())
    meet = []
    for round_ in range(ROUNDS):
        meet.append(collisions(values.select("value", surrogate(F.col("value"), key, round_).alias("surrogate"))).count())
        if not meet[-1]:
            return round_
    return int(min(range(ROUNDS), key=meet.__getitem__))


def replaced(text: Column, key: str, round_: int = 0) -> Column:
    """The text with every entity replaced; unchanged without any, null for null."""
    between = F.split(text, ENTITY, -1)
    renewed = F.transform(found_in(text), lambda v: surrogate(v, key, round_))
    woven = F.zip_with(between, renewed, lambda gap, new: F.concat(gap, F.coalesce(new, F.lit(""))))
    return F.when(F.size(found_in(text)) > 0, F.array_join(woven, "")).otherwise(text)


def anonymise(docs: DataFrame, key: str = "surrogates") -> DataFrame:
    """All columns of docs, text replaced.  Null texts stay null, repeated rows and values are replaced alike, an empty table stays empty."""
    round_ = settled_round(docs, key)
    return docs.withColumn("text", replaced(F.col("text").cast("string"), key, round_))
