"""Replacing personal data and secrets by keyed surrogates, with Spark expressions only.

A detected entity is replaced by one of its own type and form that a secret key and its canonical form
determine, so that all its occurrences, in any document and any spelling of the same number or address, get the
same replacement.  Digits become digits, letters letters of their case and script (of scripts without a table: Latin ones),
other signs beyond ASCII letters, ASCII separators stay; card numbers keep their first digit and a valid check digit, network
addresses stay addresses, telephone numbers keep the country code, mail addresses of one domain stay of one domain, names keep
title, gender and script.  A secret without any letter or digit becomes a keyed token.
A family name is an entity of its own, whether it stands alone or behind a given name, so that "Mr A B" and "Mr B" stay
one family even where one of them draws again; a given name is an entity together with its family name.

Distinctness is checked over the whole corpus: all distinct entities and their surrogates are compared, and an
entity whose surrogate is taken by another one, or is itself found in the corpus, draws again until none is.
From draw `GROW` on (names: from the first redraw) forms get longer with each draw, so that every entity settles, however full
the space of its own form is.  Redraws reach the rewriting as a literal map while they are few (`FEW`), and by a join beyond that.

Defined results: a null text stays null, an empty one empty; texts without an entity are returned as they are; repeated
rows get equal results; all other columns pass through, whatever their names, and `n_entities` is added (with underscores behind it if
that name is taken).
"""

from __future__ import annotations

import unicodedata
from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .settle import settle, spare, unused

#: Redraws up to this number travel inside the plan.
FEW = 2000
#: Redraws of an entity that keep its length; each later one adds a character.
GROW = 3

_TITLES_M = "Mr|Herr|Monsieur|Señor|Signor|господин|г-н|Κύριος"
_TITLES_F = "Mrs|Ms|Miss|Frau|Madame|Mme|Señora|Signora|госпожа|г-жа|Κυρία"
_OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
_SECRET = r"(?:password|passwd|pwd|secret|api_key|apikey|access_token)[=:]"
#: What is detected, in the order in which alternatives are tried.
PATTERNS: dict[str, str] = {
    "mail": r"(?<![\p{L}\p{N}._%+\-])[\p{L}\p{N}._%+\-]++@[\p{L}\p{N}\-]{1,63}(?:\.[\p{L}\p{N}\-]{1,63}){0,8}\.\p{L}{2,24}",
    "secret": rf"(?<![\p{{L}}\p{{N}}_]){_SECRET}[^\s\"'<>]{{4,}}+",
    "cloud_key": r"(?<![A-Za-z0-9])(?:AKIA|ASIA)[A-Z0-9]{16}(?![A-Za-z0-9])",
    "hex": r"(?<![A-Za-z0-9])(?:[0-9a-f]{32,}+|[0-9A-F]{32,}+)(?![A-Za-z0-9])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "card": r"(?<![\p{L}\p{N}.\-])(?:\d{4}(?:[ \-]?\d{4}){3}|3[47]\d{2}[ \-]?\d{6}[ \-]?\d{5})(?![\p{L}\p{N}])",
    "ip": rf"(?<![\p{{L}}\p{{N}}.])(?:{_OCTET}\.){{3}}{_OCTET}(?![\p{{L}}\p{{N}}]|\.\d)",
    "ssn": r"(?<![\p{L}\p{N}\-])\d{3}-\d{2}-\d{4}(?![\p{L}\p{N}\-])",
    "phone": r"(?<![\p{L}\p{N}])(?:\+\d{1,3}[ .\-]?(?:\(\d{1,4}\)[ .\-]?)?\d{2,4}(?:[ .\-]?\d{2,4}){1,4}|\(\d{3}\) ?\d{3}[ .\-]\d{4}|\d{3}[.\-]\d{3}[.\-]\d{4})(?![\p{L}\p{N}])",
    "name": rf"(?<![\p{{L}}\p{{N}}])(?:{_TITLES_M}|{_TITLES_F})\.? \p{{Lu}}\p{{Ll}}{{1,30}}(?: \p{{Lu}}\p{{Ll}}{{1,30}})?(?![\p{{L}}\p{{N}}])",
}
DETECTOR = "|".join(PATTERNS.values())

#: Every match of the detector holds one of these; a text without any is not searched further.
SIGNS = ["@", "AKIA", "ASIA", "password", "passwd", "pwd", "secret", "api_key", "apikey", "access_token", *_TITLES_M.split("|"), *_TITLES_F.split("|")]

_LATIN = "abcdefghijklmnopqrstuvwxyz"
_WIDTH = 30


def _drawn_letters() -> tuple[str, str]:
    """(index, rows) of what is drawn beyond ASCII: each 16 characters have a row for upper case, lower case, other letters and digits.

    A row holds characters of that class and script (the first word of the name) from the 128 around, or where there are none,
    ASCII ones.  index has one character for each row asked for.
    """
    rows: dict[str, int] = {}
    index = []
    script = lambda c: unicodedata.name(c, "").split(" ")[0]
    for block in range(512):
        own = [chr(x) for x in range(128 * block, 128 * block + 128) if not 0xD800 <= x < 0xE000]
        kinds = {c: unicodedata.category(c) for c in own}
        for part in range(8):
            for classes, other in ((("Lu",), _LATIN.upper()), (("Ll",), _LATIN), (("Lo", "Lm", "Lt"), _LATIN), (("Nd",), "0123456789")):
                first = next((c for c in own[16 * part : 16 * part + 16] if kinds[c] in classes), None)
                letters = "".join(c for c in own if kinds[c] in classes and script(c) == script(first)) if first else other
                index.append(chr(0x4E00 + rows.setdefault((letters * _WIDTH)[:_WIDTH], len(rows))))
    return "".join(index), "".join(rows)


_INDEX, _ROWS = _drawn_letters()
_GIVEN = {
    ("latin", "m"): "Adam,Bruno,Carl,David,Emil,Felix,Georg,Hugo,Ivan,Jonas,Karl,Louis,Martin,Nils,Oscar,Paul",
    ("latin", "f"): "Anna,Berta,Clara,Diana,Emma,Flora,Greta,Helena,Irene,Julia,Karin,Laura,Maria,Nina,Olga,Paula",
    ("cyrillic", "m"): "Антон,Борис,Виктор,Глеб,Денис,Егор,Захар,Игорь,Кирилл,Леонид,Максим,Никита,Олег,Павел,Роман,Степан",
    ("cyrillic", "f"): "Анна,Белла,Вера,Галина,Дарья,Елена,Жанна,Зоя,Ирина,Кира,Лидия,Мария,Нина,Ольга,Полина,Раиса",
    ("greek", "m"): "Άγγελος,Βασίλης,Γιάννης,Δημήτρης,Ευάγγελος,Ζήσης,Ηλίας,Θωμάς,Ιάσων,Κώστας,Λεωνίδας,Μάνος,Νίκος,Πέτρος,Σπύρος,Χρήστος",
    ("greek", "f"): "Άννα,Βασιλική,Γεωργία,Δήμητρα,Ελένη,Ζωή,Ηλέκτρα,Θάλεια,Ιωάννα,Κατερίνα,Λυδία,Μαρία,Νεφέλη,Όλγα,Σοφία,Χριστίνα",
}
_FAMILY = {  # starts, middles, ends
    "latin": ("Al,Ber,Cor,Dan,El,Far,Gal,Hol,Is,Jor,Kel,Lan,Mar,Nor,Or,Per", "a,an,ar,e,el,en,er,i,in,is,o,ol,or,u,un,ur", "den,berg,man,ton,well,field,ley,mond,ner,sen,son,stein,ter,vale,wood,worth"),
    "cyrillic": ("Бел,Вол,Гор,Дол,Зим,Кор,Лес,Мед,Нов,Ор,Пол,Рог,Сок,Тар,Фед,Чер", "а,ав,ак,ал,ан,ар,е,ев,ел,ен,о,ов,ок,ол,он,ор", "анин,евич,енко,ин,инов,ицин,ков,лев,ник,нов,овец,онов,ский,ович,яев,ьев"),
    "greek": ("Αλ,Βαρ,Γαλ,Δαν,Ελ,Ζαρ,Ηλ,Θεο,Καρ,Λαμ,Μαρ,Νικ,Παπ,Ραλ,Σαβ,Τσα", "α,αλ,αν,αρ,ε,ελ,εν,ερ,ι,ιν,ιρ,ο,ολ,ον,ορ,ου", "άκης,άκος,αλής,άρης,άς,έλης,ής,ίδης,ίου,νας,όγλου,όπουλος,ός,ούλης,τζής,ώτης"),
}


def let(value: Column, body: Callable[[Column], Column]) -> Column:
    """body(value) with value worked out once."""
    return F.transform(F.array(value), body)[0]


def entity_type(e: Column) -> Column:
    return (
        F.when(F.contains(e, F.lit("@")) & ~e.rlike(rf"^{_SECRET}"), F.lit("mail"))
        .when(e.rlike(rf"^{_SECRET}"), F.lit("secret"))
        .when(e.rlike(r"^(AKIA|ASIA)[A-Z0-9]{16}$"), F.lit("cloud_key"))
        .when(e.rlike(r"^[0-9A-Fa-f]{32,}$"), F.lit("hex"))
        .when(e.rlike(r"^[A-Z]{2}\d{2}"), F.lit("iban"))
        .when(e.rlike(r"^\p{L}"), F.lit("name"))
        .when(e.rlike(r"^\d+\.\d+\.\d+\.\d+$") & ~e.rlike(r"^\d{3}\.\d{3}\.\d{4}$"), F.lit("ip"))
        .when(e.rlike(r"^\d{3}-\d{2}-\d{4}$"), F.lit("ssn"))
        .when(e.rlike(r"^\d[\d \-]*$") & (F.length(F.regexp_replace(e, r"\D", "")) >= 15), F.lit("card"))
        .otherwise(F.lit("phone"))
    )


def canonical(e: Column, kind: Column) -> Column:
    """One spelling of all spellings of an entity."""
    return (
        F.when(kind.isin("mail", "hex"), F.lower(e))
        .when(kind.isin("phone", "card", "ssn", "iban"), F.regexp_replace(e, r"[^\p{L}\p{N}]", ""))
        .when(kind == "name", F.regexp_replace(e, rf"^(?:{_TITLES_M}|{_TITLES_F})\.? ", ""))
        .otherwise(e)
    )


def _hex(key: str, kind: Column, canon: Column, draw: Column) -> Column:
    seed = F.concat_ws("\n", F.lit(key), kind, canon, draw.cast("string"))
    return F.concat(F.sha2(seed, 512), F.sha2(F.concat(seed, F.lit("\n+")), 512))


def _number(h: Column, at) -> Column:
    """Byte number `at` (from 0, wrapping) of a hex string as an integer."""
    return F.conv(F.substring(h, F.lit(1) + 2 * (F.lit(at) if isinstance(at, int) else at) % 128, F.lit(2)), 16, 10).cast("int")


def _like(text: Column, h: Column, skip: Column | int = 0, by_place: Column | bool = False) -> Column:
    """text with all but ASCII separators after the first `skip` characters drawn anew inside its class.

    by_place (numbers, which are short): characters count without separators, so that spellings of one number draw alike.
    """
    drawn = lambda letters, n: F.substring(F.lit(letters), n % len(letters) + 1, F.lit(1))

    def rare(c: Column, n: Column) -> Column:
        point = F.ascii(c)
        kind = F.when(c.rlike(r"^\p{Lu}$"), 0).when(c.rlike(r"^\p{Ll}$"), 1).when(c.rlike(r"^\p{L}$"), 2).when(c.rlike(r"^\p{Nd}$"), 3)
        row = F.ascii(F.substring(F.lit(_INDEX), F.shiftright(point, 4) * 4 + kind + 1, F.lit(1))) - 0x4E00
        own = F.substring(F.lit(_ROWS), row * _WIDTH + n % _WIDTH + 1, F.lit(1))
        return F.when((point < 65536) & kind.isNotNull(), own).otherwise(drawn(_LATIN, n))

    def one(c: Column, i: Column) -> Column:
        place = F.when(by_place if isinstance(by_place, Column) else F.lit(by_place), F.length(F.regexp_replace(F.substring(text, F.lit(1), i + 1), r"[^\p{L}\p{N}]", ""))).otherwise(i + 1)

        def other(place: Column) -> Column:
            n = _number(h, place)
            out = F.when(c.rlike(r"^[\x00-/:-@\[-`{-\x7f]$") | (place <= skip), c).when(c.rlike("^[0-9]$"), (n % 10).cast("string"))
            return out.when(c.rlike("^[a-z]$"), drawn(_LATIN, n)).when(c.rlike("^[A-Z]$"), drawn(_LATIN.upper(), n)).otherwise(rare(c, n))

        return let(place, other)

    return F.array_join(F.transform(F.split(text, ""), one), "")


def _longer(draw: Column, one: Callable[[Column], Column]) -> Column:
    """One character more for each redraw beyond GROW."""
    return F.array_join(F.transform(F.sequence(F.lit(0), F.greatest(draw - GROW, F.lit(0))), lambda k: F.when(k > 0, one(k)).otherwise(F.lit(""))), "")


def _check_digit(digits: Column, parity: int) -> Column:
    """The digit that makes digits + it valid; parity of positions that are doubled (1-based from the left)."""
    def add(total: Column, item: Column) -> Column:
        v = item["d"].cast("int") * F.when(item["i"] % 2 == parity, 2).otherwise(1)
        return total + F.when(v > 9, v - 9).otherwise(v)

    items = F.transform(F.split(digits, ""), lambda c, i: F.struct(c.alias("d"), (i + 1).alias("i")))
    return F.aggregate(items, F.lit(0), add, lambda t: ((10 - t % 10) % 10).cast("string"))


def _checked(fresh: Column) -> Column:
    """A drawn card number with its check digit made right."""
    digits = F.regexp_replace(fresh, r"\D", "")
    body = F.substring(digits, F.lit(1), F.length(digits) - 1)
    check = F.when(F.length(digits) % 2 == 0, _check_digit(body, 1)).otherwise(_check_digit(body, 0))
    return F.concat(F.substring(fresh, F.lit(1), F.length(fresh) - 1), check)


def _pick(words: Column, n: Column) -> Column:
    return F.split(words, ",")[n % 16]


def _title(e: Column) -> Column:
    return F.regexp_extract(e, rf"^(?:{_TITLES_M}|{_TITLES_F})\.? ", 0)


def name_keys(e: Column) -> Column:
    """array<struct<kind, canon, e>>: the family name and, where there is one, the given name beside its family."""
    whole = canonical(e, F.lit("name"))
    parts = F.split(whole, " ")
    gender = F.when(_title(e).rlike(rf"^(?:{_TITLES_M})\.? "), F.lit("given_m")).otherwise(F.lit("given_f"))
    last = F.element_at(parts, -1)
    family = F.struct(F.lit("family").alias("kind"), last.alias("canon"), last.alias("e"))
    given = F.struct(gender.alias("kind"), whole.alias("canon"), whole.alias("e"))
    return F.when(F.size(parts) > 1, F.array(family, given)).otherwise(F.array(family))


def entity_keys(e: Column, kind: Column) -> Column:
    """array<struct<kind, canon, e>>: what of an entity is drawn; only names have two parts."""
    return F.when(kind == "name", name_keys(e)).otherwise(F.array(F.struct(kind.alias("kind"), canonical(e, kind).alias("canon"), e.alias("e"))))


def keys_of(e: Column) -> Column:
    return let(e, lambda own: let(entity_type(own), lambda kind: entity_keys(own, kind)))


def _syllables(words: Column, h: Column, draw: Column) -> Column:
    """A syllable for each redraw, so that names cannot run out."""
    return F.array_join(F.transform(F.sequence(F.lit(0), draw), lambda k: F.when(k > 0, _pick(words, _number(h, k + 2))).otherwise(F.lit(""))), "")


def _in_script(text: Column, words: dict[str, str]) -> Column:
    return F.when(text.rlike(r"^\p{IsCyrillic}"), F.lit(words["cyrillic"])).when(text.rlike(r"^\p{IsGreek}"), F.lit(words["greek"])).otherwise(F.lit(words["latin"]))


def _listed(text: Column) -> Column:
    return text.rlike(r"^[\p{IsLatin}\p{IsCyrillic}\p{IsGreek}]")


def _family(last: Column, draw: Column, key: str) -> Column:
    starts, middles, ends = (_in_script(last, {script: all_[i] for script, all_ in _FAMILY.items()}) for i in range(3))

    def made(h: Column) -> Column:
        spelled = F.concat(_pick(starts, _number(h, 0)), _pick(middles, _number(h, 1)), _syllables(middles, h, draw), _pick(ends, _number(h, 2)))
        return F.when(_listed(last), spelled).otherwise(_like(F.concat(last, F.repeat(F.lower(F.substring(last, 1, 1)), draw)), h))

    return let(_hex(key, F.lit("family"), last, draw), made)


def _given(whole: Column, kind: Column, draw: Column, key: str) -> Column:
    """The first draw depends on the given name alone, later ones on the whole name."""
    first = F.substring_index(whole, " ", 1)
    middles = _in_script(whole, {script: all_[1] for script, all_ in _FAMILY.items()})
    words = F.when(kind == "given_m", _in_script(whole, {s: w for (s, g), w in _GIVEN.items() if g == "m"})).otherwise(_in_script(whole, {s: w for (s, g), w in _GIVEN.items() if g == "f"}))
    seed = F.when(draw == 0, first).otherwise(whole)

    def made(h: Column) -> Column:
        spelled = F.concat(_pick(words, _number(h, 0)), _syllables(middles, h, F.greatest(draw - 1, F.lit(0))))
        return F.when(_listed(first), spelled).otherwise(_like(F.concat(first, F.repeat(F.lower(F.substring(first, 1, 1)), draw)), h))

    return let(_hex(key, kind, seed, draw), made)


def _name(e: Column, keys: Column, key: str) -> Column:
    family, given = keys[0], F.get(keys, 1)
    last = _family(family["canon"], family["draw"], key)
    first = F.concat(_given(given["canon"], given["kind"], given["draw"], key), F.lit(" "))
    return F.concat(_title(e), F.when(given.isNotNull(), first).otherwise(F.lit("")), last)


def drawn_form(e: Column, kind: Column, canon: Column, draw: Column, key: str) -> Column:
    """Canonical form of what a key becomes; a given name is compared beside its own family name, which maps one to one."""
    return (
        F.when(kind == "family", _family(canon, draw, key))
        .when(kind.isin("given_m", "given_f"), F.concat(_given(canon, kind, draw, key), F.lit(" "), F.substring_index(canon, " ", -1)))
        .otherwise(canonical(surrogate(e, kind, canon, draw, key), kind))
    )


def surrogate(e: Column, kind: Column, canon: Column, draw: Column, key: str) -> Column:
    def made(h: Column) -> Column:
        domain = F.lower(F.substring_index(e, "@", -1))
        place = F.length(domain) - F.length(F.substring_index(domain, ".", -1)) - 1
        same_domain = let(_hex(key, F.lit("domain"), domain, F.lit(0)), lambda d: _like(F.substring(domain, F.lit(1), place), d))
        sign, hidden = F.regexp_extract(e, rf"^{_SECRET}", 0), F.regexp_replace(e, rf"^{_SECRET}", "")
        country = F.when(e.startswith("+"), F.length(F.regexp_extract(e, r"^\+(\d{1,3}?)(?=[ .\-(])", 1))).otherwise(F.lit(0))
        octet = lambda n: (_number(h, n) % 254 + 1).cast("string")
        # long hex strings: a block of digits for each 128 of them
        blocks = F.array_join(F.transform(F.sequence(F.lit(0), F.floor((F.length(e) - 1) / 128).cast("int")), lambda k: F.sha2(F.concat_ws("\n", h, k.cast("string")), 512)), "")
        hex_digits = F.substring(blocks, F.lit(1), F.length(e))
        own = F.when(kind == "mail", F.substring_index(e, "@", 1)).when(kind == "secret", hidden).when(kind == "cloud_key", F.substring(e, 5, 16)).when(kind.isin("hex", "ip"), F.lit("")).otherwise(e)
        skip = F.when(kind == "iban", 2).when(kind == "card", 1).when(kind == "phone", country).otherwise(0)
        more = _longer(draw, lambda k: F.when(kind.isin("mail", "secret", "cloud_key"), F.substring(F.lit(_LATIN), _number(h, k + 40) % 26 + 1, F.lit(1))).otherwise((_number(h, k + 40) % 10).cast("string")))

        def spelled(like: Column) -> Column:
            return (
                F.when(kind == "mail", F.concat(like, more, F.lit("@"), same_domain, F.lit("."), F.substring_index(domain, ".", -1)))
                .when(kind == "secret", F.concat(sign, F.when(hidden.rlike(r"[^\x00-/:-@\[-`{-\x7f]"), like).otherwise(F.substring(h, 1, 8)), more))
                .when(kind == "cloud_key", F.concat(F.substring(e, 1, 4), like, F.upper(more)))
                .when(kind == "hex", F.concat(F.when(e.rlike("[A-F]"), F.upper(hex_digits)).otherwise(hex_digits), more))
                .when(kind == "ip", F.concat(F.concat_ws(".", (_number(h, 0) % 223 + 1).cast("string"), octet(1), octet(2), octet(3)), more))
                .when(kind == "card", F.concat(_checked(like), more))
                .otherwise(F.concat(like, more))
            )

        return let(_like(own, h, skip, kind.isin("iban", "card", "ssn", "phone")), spelled)

    return let(_hex(key, kind, canon, draw), made)


def found_in(text: Column) -> Column:
    """All matches; the detector runs only over texts that hold a sign or enough digits for the other types."""
    digits = text.rlike(r"\d\D{0,3}\d\D{0,3}\d\D{0,3}\d|\d\.\d{1,3}\.|[0-9a-fA-F]{32}|[A-Z]{2}\d{2} ?[A-Z0-9]{4}")
    signs = digits
    for sign in SIGNS:
        signs = signs | F.contains(text, F.lit(sign))
    none = F.array().cast("array<string>")
    return F.when(text.isNull(), F.lit(None)).when(signs, F.regexp_extract_all(text, F.lit(DETECTOR), F.lit(0))).otherwise(none)


def name_of(kind: Column, canon: Column) -> Column:
    """A digest that stands for an entity, however long its spelling is."""
    return F.md5(F.concat_ws("\n", kind, canon))


def entity_table(docs: DataFrame, text_col: str, key: str) -> DataFrame:
    """Rows (kind, canon, e, draw, made) of every distinct entity of the corpus; no two of a kind share `made`."""
    found = docs.select(F.explode(F.array_distinct(found_in(F.col(text_col)))).alias("e"))
    found = found.select(F.explode(keys_of(F.col("e"))).alias("x")).select("x.*")
    table = settle(found.groupBy("kind", "canon").agg(F.min("e").alias("e")).withColumn("draw", F.lit(0)))
    made = let(F.struct("e", "kind", "canon", "draw"), lambda s: drawn_form(s["e"], s["kind"], s["canon"], s["draw"], key))
    form = lambda df: df.withColumn("made", made)
    table = settle(form(table))
    real = table.select("kind", F.col("canon").alias("made")).withColumn("is_real", F.lit(True))
    while True:  # each redraw beyond GROW has room for many more forms, so rounds end
        winner = table.groupBy("kind", "made").agg(F.min(F.struct("draw", "canon")).alias("w"), F.count("*").alias("n")).filter("n > 1").select("kind", "made", F.col("w.canon").alias("winner"))
        clash = table.join(winner, ["kind", "made"], "left").join(real, ["kind", "made"], "left")
        again = F.col("is_real").isNotNull() | (F.col("winner").isNotNull() & (F.col("winner") != F.col("canon")))
        clash = clash.withColumn("again", again)
        if not clash.filter("again").limit(1).count():
            return table
        table = settle(form(clash.withColumn("draw", F.col("draw") + F.col("again").cast("int")).select("kind", "canon", "e", "draw")))


def _rewritten(text: Column, found: Column, draws: Callable[[Column, Column], Column], key: str) -> Column:
    def one(e: Column) -> Column:
        drawn = lambda kind: F.transform(entity_keys(e, kind), lambda k: F.struct(k["kind"].alias("kind"), k["canon"].alias("canon"), draws(k["kind"], k["canon"]).alias("draw")))
        form = lambda kind, keys: F.when(kind == "name", _name(e, keys, key)).otherwise(surrogate(e, kind, keys[0]["canon"], keys[0]["draw"], key))
        return let(entity_type(e), lambda kind: let(drawn(kind), lambda keys: form(kind, keys)))

    made = F.transform(found, one)
    return F.when(F.size(found) > 0, F.array_join(F.transform(F.split(text, DETECTOR, -1), lambda p, i: F.concat(p, F.coalesce(F.get(made, i), F.lit("")))), "")).otherwise(text)


def replace_entities(docs: DataFrame, text_col: str = "text", key: str = "surrogate-key", count_col: str = "n_entities") -> DataFrame:
    """docs with every entity of text_col replaced, and the number of entities."""
    redrawn = entity_table(docs, text_col, key).filter("draw > 0")
    known = redrawn.select(name_of(F.col("kind"), F.col("canon")).alias("k"), "draw")
    n_redrawn = known.count()
    count_col = unused(docs, count_col)
    mine, held, ident = spare(docs, "found", "draws", "ident")
    body = F.col(f"`{text_col}`")
    marked = docs.withColumn(mine, found_in(body))
    if not n_redrawn:
        draws = lambda kind, canon: F.lit(0)
    elif n_redrawn <= FEW:
        pairs = [x for row in known.collect() for x in (F.lit(row["k"]), F.lit(row["draw"]))]  # FEW rows at most
        draws = lambda kind, canon: F.coalesce(F.try_element_at(F.create_map(*pairs), name_of(kind, canon)), F.lit(0))
    else:
        seen = marked.select(F.xxhash64(body).alias("i"), F.explode(F.array_distinct(mine)).alias("e"))
        seen = seen.select("i", F.explode(keys_of(F.col("e"))).alias("x")).select("i", name_of(F.col("x.kind"), F.col("x.canon")).alias("k")).distinct()
        per_text = seen.join(known, "k").groupBy("i").agg(F.map_from_entries(F.collect_list(F.struct("k", "draw"))).alias(held)).withColumnRenamed("i", ident)
        marked = marked.join(per_text, F.xxhash64(body) == F.col(ident), "left")
        draws = lambda kind, canon: F.coalesce(F.try_element_at(F.col(held), name_of(kind, canon)), F.lit(0))
    made = _rewritten(body, F.col(mine), draws, key)
    return marked.select(*[made.alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns], F.coalesce(F.size(mine), F.lit(0)).cast("bigint").alias(count_col))
