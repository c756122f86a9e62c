"""Surrogates for personal data and secrets, in DataFrame functions only (operator 7).

Detected entities are replaced by others of their kind. A surrogate is made from the entity alone by a keyed
permutation: each character moves within its class (digit, letter of a script, vowel or consonant of a name) by an
amount that hangs on the key, the kind and all characters before it, once from the left and once from the right. Equal
entities therefore get equal surrogates everywhere, in any spelling of the same number or address, and different ones
of a kind stay different. What carries the type is kept: country codes, top-level domains, honorifics and the last
letter of a name (and with them its gender), check digits that fit or fail as before, lengths, separators and case.

Names are found by honorifics and by phrases that introduce them. Where a text has such a name, its bare mentions, and
those of the surname of a name of two parts, are found as well; each part of a name has one surrogate of its own, so
"Mr John Smith", "John Smith" and "Smith" stay one person.

The collision check compares all surrogates with all entities of the table: one that is a real entity, or that two
entities share, is made again under another number. After some of these the format is widened (names, addresses and
secrets get longer); what still collides then, because its format is used up or nothing in it can move, gets a keyed
mask in brackets. So no input is refused.

Null text stays null, empty text empty, text without entities as it is. Rows may repeat. All columns stay, whatever
their names; only the text changes, and columns n_entities and kinds are set, over ones of these names. An empty table
gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import written

#: Honorifics, by which names are found and their gender kept.
HONORIFICS = ("Mr", "Mrs", "Ms", "Miss", "Mister", "Herr", "Frau", "Monsieur", "Madame", "Mme", "Mlle", "Señor", "Señora", "Sr", "Sra", "Don", "Doña", "Господин", "Госпожа", "Κύριος", "Κυρία")

#: Phrases that introduce a name.
CUES = ("My name is", "my name is", "Mein Name ist", "mein Name ist", "Je m'appelle", "je m'appelle", "Me llamo", "me llamo", "Mi nombre es", "mi nombre es", "Меня зовут", "меня зовут", "Με λένε", "με λένε", "Name:", "Nom:", "Nombre:")
_HEAD = r"(?:(?:" + "|".join(HONORIFICS) + r")\.?|" + "|".join(CUES) + ") "
_PART = r"\p{Lu}\p{Ll}+(?:[\-'’]\p{Lu}\p{Ll}+)*"

#: The pattern of each kind (Java), tried in this order at each place.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]++@[A-Za-z0-9\-]+(?:\.[A-Za-z0-9\-]+)+",
    "secret": r"(?<!\p{L})(?i:password|passwd|pwd|secret|token|api[_\-]?key)\s{0,3}[=:]\s{0,3}[\"']?(?=[+/_\-]*[A-Za-z0-9])[A-Za-z0-9+/_\-]{8,}",
    "access_key": r"(?<![A-Za-z0-9])AKIA[A-Z0-9]{16}(?![A-Za-z0-9])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ip": r"(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?!\d|\.\d)",
    "phone": r"(?<![\d])(?:\+\d{1,3}[ .\-]?)?(?:\(\d{3}\)[ .\-]?|\d{3}[ .\-])\d{3}[ .\-]\d{4}(?!\d)",
    "ssn": r"(?<![\d\-])\d{3}-\d{2}-\d{4}(?![\d\-])",
    "card": r"(?<!\d)(?:\d{4}[ \-]\d{4}[ \-]\d{4}[ \-]\d{4}|\d{13,19})(?!\d)",
    "name": rf"(?<!\p{{L}}){_HEAD}{_PART}(?: {_PART})?",
}
#: All kinds at once: those that begin with a letter only where a word begins, those of digits only at what opens a number.
ANY = "(?<![A-Za-z0-9])(?:" + "|".join(PATTERNS[k] for k in ("email", "secret", "access_key", "iban")) + ")|(?=[0-9+(])(?:" + "|".join(PATTERNS[k] for k in ("ip", "phone", "ssn", "card")) + ")|(?=[" + "".join(sorted({h[0] for h in HONORIFICS + CUES})) + "])" + PATTERNS["name"]
_SECRET_HEAD = r"^(?i:[a-z_\-]+\s{0,3}[=:]\s{0,3}[\"']?)"
_NAME_HEAD = "^" + _HEAD

#: The classes within which characters move, in lower case.
DIGITS = "0123456789"
SCRIPTS = ("abcdefghijklmnopqrstuvwxyz", "àáâãäåæçèéêëìíîïñòóôõöøùúûüýÿ", "αβγδεζηθικλμνξοπρστυφχψω", "абвгдежзийклмнопрстуфхцчшщъыьэюя")
HEX = ("abcdef",)
SPOKEN = ("aeiou", "bcdfghjklmnpqrstvwxyz", "àáâãäåæèéêëìíîïòóôõöøùúûü", "çñýÿ", "αεηιουω", "βγδζθκλμνξπρστφχψ", "аеиоуыэюя", "бвгдйжзклмнпрстфхцчшщъь")
ACCENTED = ("āăąēĕėęěĩīĭįōŏőœũūŭůűųŷ", "ćĉċčďđĝğġģĥħĵķĺļľłńņňŋŕŗřśŝşšţťŧŵźżžðþ", "άέήίόύώϊϋ", "ёєії", "ґђјљњћџѓќў")
#: The letters that widen a name, consonants and vowels of its script.
WIDENING = {"[а-яёєіїґ]": ("внкрст", "аеио"), "[α-ωά-ώ]": ("λνρσκμ", "αειο"), "": ("lmnrst", "aeio")}
#: Turns under which a surrogate has the entity's format, and those until it is masked.
SAME_FORMAT, LAST_TURN = 3, 9


def _let(value: Column, use) -> Column:
    """use(value), with the value worked out once."""
    return F.element_at(F.transform(F.array(value), use), 1)


def kind_of(entity: Column) -> Column:
    """The first kind whose pattern the whole entity matches; a name where there is none."""
    out = F.when(F.lit(False), F.lit(None).cast("string"))
    for kind, pattern in PATTERNS.items():
        out = out.when(entity.rlike(f"^(?:{pattern})$"), F.lit(kind))
    return out.otherwise("name")  # a bare mention


def _digits(x: Column) -> Column:
    return F.regexp_replace(x, r"\D", "")


def identity(kind: Column, entity: Column) -> Column:
    """What all spellings of the entity have in common."""
    return (
        F.when(kind == "email", F.lower(entity))
        .when(kind == "secret", F.regexp_replace(entity, _SECRET_HEAD, ""))
        .when(kind == "iban", F.regexp_replace(entity, " ", ""))
        .when(kind == "phone", F.right(_digits(entity), F.lit(10)))
        .when(kind.isin("card", "ssn"), _digits(entity))
        .when(kind == "name", F.lower(F.regexp_replace(entity, _NAME_HEAD, "")))
        .otherwise(entity)
    )


def _amount(*parts: Column) -> Column:
    """A number below 2^48 that hangs on the parts; they never hold the character between them."""
    return F.conv(F.substring(F.sha2(F.concat_ws("\x1f", *parts).cast("binary"), 256), 1, 12), 16, 10).cast("bigint")


#: How many letters a class may have.
_WIDTH = 48


def _classes(*classes: str) -> Column:
    """All letters, each class at a multiple of the width, and the classes' sizes."""
    assert all(len(c) <= _WIDTH for c in classes)
    return F.struct(F.lit("".join(c.ljust(_WIDTH, "\0") for c in classes)).alias("t"), F.array(*(F.lit(len(c)) for c in classes)).alias("n"))


def _moved(c: Column, by: Column, classes: Column) -> Column:
    """The letter that is so many behind in its class, in the same case; what is in no class stays."""
    low = F.lower(c)

    def new(at: Column) -> Column:
        start = F.floor((at - 1) / _WIDTH) * _WIDTH
        size = F.element_at(classes["n"], (start / _WIDTH + 1).cast("int"))
        letter = F.substring(classes["t"], (start + F.pmod(at - 1 - start + by, size) + 1).cast("int"), F.lit(1))
        return F.when((c == "") | (at == 0), c).when(c == low, letter).otherwise(F.upper(letter))

    return _let(F.instr(classes["t"], low), new)


def _walked(text: Column, tag: Column, classes: Column) -> Column:
    """Every character moved by what the tag and the characters before it give."""
    start = F.struct(F.lit("").alias("seen"), F.lit("").alias("out"))
    step = lambda a, c: F.struct(F.concat(a["seen"], F.lower(c)).alias("seen"), F.concat(a["out"], _let(_amount(tag, a["seen"]), lambda by: _moved(c, by, classes))).alias("out"))
    return F.aggregate(F.split(text, ""), start, step, lambda a: a["out"])


def _permuted(text: Column, tag: Column, classes: Column) -> Column:
    return F.reverse(_walked(F.reverse(_walked(text, F.concat(tag, F.lit(">")), classes)), F.concat(tag, F.lit("<")), classes))


def _luhn(first: Column) -> Column:
    """The check digit of the digits before it."""
    doubled = lambda x: F.when(x > 4, 2 * x - 9).otherwise(2 * x)
    value = F.transform(F.filter(F.split(F.reverse(first), ""), lambda c: c != ""), lambda c, i: F.when(i % 2 == 0, doubled(c.cast("int"))).otherwise(c.cast("int")))
    return F.pmod(-F.aggregate(value, F.lit(0), lambda s, x: s + x), F.lit(10))


def _card(number: Column, new: Column) -> Column:
    """The new digits with a last one that fits or fails as the number's does."""
    last = F.right(number, F.lit(1)).cast("int")
    return F.concat(new, F.pmod(_luhn(new) + last - _luhn(F.left(number, F.length(number) - 1)), F.lit(10)).cast("string"))


def _ip(address: Column, tag: Column) -> Column:
    """A Feistel permutation of the 32 bits."""
    part = F.transform(F.split(address, r"\."), lambda p: p.cast("bigint"))
    left, right = part[0] * 256 + part[1], part[2] * 256 + part[3]
    pair = F.aggregate(
        F.array(*(F.lit(k) for k in range(4))), F.struct(left.alias("l"), right.alias("r")),
        lambda a, k: F.struct(a["r"].alias("l"), a["l"].bitwiseXOR(F.pmod(_amount(tag, k.cast("string"), a["r"].cast("string")), F.lit(65536))).alias("r")),
    )
    whole = lambda x: F.concat_ws(".", F.floor(x / 256).cast("string"), F.pmod(x, F.lit(256)).cast("string"))
    return _let(pair, lambda p: F.concat_ws(".", whole(p["l"]), whole(p["r"])))


def _iban(account: Column, new: Column) -> Column:
    """Country kept, the new account, check digits that are right if they were."""
    land, stated, own = F.left(account, F.lit(2)), F.substring(account, 3, 2).cast("int"), F.substring(account, 5, 40)

    def check(x: Column) -> Column:
        value = lambda c: F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)
        chars = F.filter(F.split(F.concat(x, land, F.lit("00")), ""), lambda c: c != "")
        return 98 - F.aggregate(chars, F.lit(0), lambda s, c: F.pmod(s * F.when(c.rlike("[0-9]"), 10).otherwise(100) + value(c), F.lit(97)))

    return F.concat(land, F.lpad(F.pmod(check(new) + stated - check(own), F.lit(97)).cast("string"), 2, "0"), new)


def replacement(kind: Column, who: Column, key: str, turn: Column) -> Column:
    """The surrogate's identity for an entity's (of one part of it, for a name), under a turn's number."""
    return _let(F.concat_ws("\x1e", F.lit(key), kind, turn.cast("string")), lambda tag: _replacement(kind, who, tag, turn))


def _replacement(kind: Column, who: Column, tag: Column, turn: Column) -> Column:
    mask = F.concat(F.lit("["), kind, F.lit("-"), F.left(F.sha2(F.concat_ws("\x1f", tag, who).cast("binary"), 256), F.lit(16)), F.lit("]"))
    # what moves: of an address what stands before and behind the @; of a name all but its last letter, which may mark
    # the gender; of a number all but its check digits
    cores = (
        F.when(kind == "email", F.array(F.substring_index(who, "@", 1), F.regexp_extract(who, r"@(.*)\.[^.]*$", 1)))
        .when(kind.isin("card", "name"), F.array(F.left(who, F.length(who) - 1)))
        .when(kind == "iban", F.array(F.substring(who, 5, 40)))
        .when(kind == "access_key", F.array(F.substring(who, 5, 16)))
        .when(kind == "ip", F.array().cast("array<string>"))
        .otherwise(F.array(who))
    )
    plain = F.when((kind == "secret") & F.lower(who).rlike("^[0-9a-f]+$"), _classes(DIGITS, *HEX)).otherwise(_classes(DIGITS, *SCRIPTS))
    classes = F.when(kind == "name", _classes(DIGITS, *SPOKEN, *ACCENTED)).otherwise(plain)
    moved = _let(classes, lambda own: F.transform(cores, lambda core, i: _permuted(core, F.concat(tag, i.cast("string")), own)))

    def whole(new: Column) -> Column:
        return (
            F.when(kind == "email", F.concat(new[0], F.lit("@"), new[1], F.lit("."), F.substring_index(who, ".", -1)))
            .when(kind == "ip", _ip(who, tag))
            .when(kind == "card", _card(who, new[0]))
            .when(kind == "iban", _iban(who, new[0]))
            .when(kind == "access_key", F.concat(F.lit("AKIA"), new[0]))
            .when(kind == "name", F.concat(new[0], F.right(who, F.lit(1))))
            .otherwise(new[0])
        )

    made = _let(moved, whole)
    return F.when(turn > LAST_TURN, mask).otherwise(_let(made, lambda new: F.when(turn > SAME_FORMAT, _widened(kind, who, new, tag, turn)).otherwise(new)))


def _widened(kind: Column, who: Column, new: Column, tag: Column, turn: Column) -> Column:
    """With syllables before a name's last letter or an address's @, or digits behind a secret: more with each turn."""
    by = lambda i: _amount(tag, who, i.cast("string"))
    letter = lambda letters, n: F.substring(letters, (F.pmod(n, F.length(letters)) + 1).cast("int"), F.lit(1))
    steps = F.sequence(F.lit(1), turn - SAME_FORMAT)

    first, second = (F.when(F.lit(False), "") for _ in range(2))
    for pattern, letters in WIDENING.items():
        first, second = (x.when(who.rlike(pattern), y) if pattern else x.otherwise(y) for x, y in ((first, letters[0]), (second, letters[1])))
    script = F.array_join(F.transform(steps, lambda i: _let(by(i), lambda n: F.concat(letter(first, n), letter(second, F.floor(n / 64))))), "")
    digits = F.array_join(F.transform(steps, lambda i: F.pmod(by(i), F.lit(100)).cast("string")), "")
    return (
        F.when(kind == "name", F.concat(F.left(new, F.length(new) - 1), script, F.right(new, F.lit(1))))
        .when(kind == "email", F.concat(F.substring_index(new, "@", 1), script, F.lit("@"), F.substring_index(new, "@", -1)))
        .when(kind == "secret", F.concat(new, digits))
        .otherwise(new)
    )


def dressed(kind: Column, entity: Column, new: Column) -> Column:
    """The surrogate in the entity's spelling."""
    step = lambda a, c: F.when(c.rlike("^[0-9]$"), F.struct(F.concat(a["out"], F.substring(a["left"], F.lit(1), F.lit(1))).alias("out"), F.substring(a["left"], F.lit(2), F.lit(40)).alias("left"))).otherwise(F.struct(F.concat(a["out"], c).alias("out"), a["left"].alias("left")))
    # digits beyond the new ones stand in front: the country code of a phone number
    digits = _digits(entity)
    whole = F.concat(F.left(digits, F.length(digits) - F.length(new)), new)
    spaced = F.aggregate(F.split(entity, ""), F.struct(F.lit("").alias("out"), whole.alias("left")), step, lambda a: a["out"])
    cased = F.when(entity == F.upper(entity), F.upper(new)).otherwise(new)
    head = F.regexp_extract(entity, _NAME_HEAD, 0)
    capital = F.array_join(F.transform(F.split(new, "-"), lambda x: F.array_join(F.transform(F.split(x, "'"), F.initcap), "'")), "-")
    return (
        F.when(new.contains("[") & (kind != "name"), F.concat(F.when(kind == "secret", F.regexp_extract(entity, _SECRET_HEAD, 0)).otherwise(""), new))
        .when(kind == "email", cased)
        .when(kind == "secret", F.concat(F.regexp_extract(entity, _SECRET_HEAD, 0), new))
        .when(kind.isin("phone", "card", "ssn"), spaced)
        .when(kind == "name", F.concat(head, F.when(new.contains("["), new).otherwise(capital)))
        .when((kind == "iban") & entity.contains(" "), F.trim(F.regexp_replace(new, "(.{4})", "$1 ")))
        .otherwise(new)
    )


_MARK = ""


def _cut(text: Column, pattern: Column) -> Column:
    marked = F.split(F.regexp_replace(text, pattern, F.lit(f"{_MARK}$0{_MARK}")), _MARK, -1)
    # a text that holds the mark itself is searched twice instead
    found = F.regexp_extract_all(text, pattern, F.lit(0))
    between = F.zip_with(F.split(text, pattern, F.lit(-1)), found, lambda g, m: F.filter(F.array(g, m), lambda x: x.isNotNull()))
    return F.when(text.contains(_MARK), F.flatten(between)).otherwise(marked)


def parts_of(text: Column) -> Column:
    """The text cut at its entities: every second part, from the second on, is one.

    Where names are introduced, the text is cut once more, at its bare mentions of them too."""

    def again(parts: Column) -> Column:
        named = F.filter(parts, lambda p, i: (i % 2 == 1) & p.rlike(f"{_NAME_HEAD}{_PART}(?: {_PART})?$"))
        whole = F.transform(named, lambda p: F.regexp_replace(p, _NAME_HEAD, ""))
        last = F.filter(F.transform(whole, lambda n: F.when(n.contains(" "), F.substring_index(n, " ", -1))), lambda n: n.isNotNull())
        # the longest first; names are letters, spaces, hyphens and apostrophes: no pattern's signs
        order = F.transform(F.sort_array(F.transform(F.array_distinct(F.concat(whole, last)), lambda n: F.struct(F.length(n).alias("l"), n.alias("n"))), asc=False), lambda x: x["n"])
        pattern = F.concat(F.lit(ANY + r"|(?<!\p{L})(?:"), F.array_join(order, "|"), F.lit(r")(?!\p{L})"))
        return F.when(F.size(named) > 0, _cut(text, pattern)).otherwise(parts)

    return _let(_cut(text, F.lit(ANY)), again)


def _entities(parts: Column) -> Column:
    """The entities in order, as text, kind and units: what all spellings have in common, the parts of a name apart."""
    found = F.transform(F.filter(parts, lambda p, i: i % 2 == 1), lambda m: F.struct(m.alias("text"), kind_of(m).alias("kind")))
    units = lambda e: F.when(e["kind"] == "name", F.split(identity(e["kind"], e["text"]), " ")).otherwise(F.array(identity(e["kind"], e["text"])))
    return F.transform(found, lambda e: F.struct(e["text"].alias("text"), e["kind"].alias("kind"), units(e).alias("units")))


def _units(found: Column) -> Column:
    """Kind and who of all entities' units."""
    return F.flatten(F.transform(found, lambda e: F.transform(e["units"], lambda u: F.struct(e["kind"].alias("kind"), u.alias("who")))))


def collisions(entities: DataFrame, key: str) -> DataFrame:
    """kind, who, turn of the entities (kind, who; distinct) whose first surrogate is another entity or not its own."""
    real = entities.select(F.col("kind").alias("k"), F.col("who").alias("real"))
    open_, taken, out = entities, None, None
    new = replacement(F.col("kind"), F.col("who"), key, F.col("turn"))
    for turn in range(1, LAST_TURN + 1):
        made = open_.withColumn("turn", F.lit(turn)).withColumn("new", new).drop("turn")
        if turn > 1:
            made = written(made, "surrogates")
        clash = made.join(real, (F.col("new") == F.col("real")) & (F.col("kind") == F.col("k")), "left_semi").select("kind", "who")
        shared = made.groupBy("kind", "new").agg(F.min("who").alias("keeps"), F.count("*").alias("n")).filter("n > 1")
        clash = clash.union(made.join(shared, ["kind", "new"]).filter("who <> keeps").select("kind", "who"))
        if taken is not None:
            clash = clash.union(made.join(taken, ["kind", "new"], "left_semi").select("kind", "who"))
        clash = written(clash.distinct(), "clashes")
        none_left = not clash.take(1)
        if turn == 1 and none_left:
            return clash.withColumn("turn", F.lit(1))
        settled = made if none_left else made.join(clash, ["kind", "who"], "left_anti")
        taken = settled.select("kind", "new") if taken is None else taken.union(settled.select("kind", "new"))
        if turn > 1:
            again = settled.select("kind", "who", F.lit(turn).alias("turn"))
            out = again if out is None else out.union(again)
        if none_left:
            return out
        open_ = clash
    return out.union(open_.withColumn("turn", F.lit(LAST_TURN + 1)))  # masked


def surrogates(docs: DataFrame, key: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """docs with the entities of the text column replaced; and n_entities, kinds (array), what was replaced in order.

    key is secret: who has it can undo the replacement."""
    own = [f"own{k}" for k in range(len(docs.columns))]
    source, text = docs.toDF(*own), F.col(own[docs.columns.index(text_col)])
    text_of = own[docs.columns.index(text_col)]

    def replaced(rows: DataFrame, turn) -> DataFrame:
        found = rows.withColumn("parts", parts_of(text)).withColumn("found", F.when(F.size("parts") > 1, _entities(F.col("parts"))))
        whole_new = lambda e: F.array_join(F.transform(e["units"], lambda u: replacement(e["kind"], u, key, turn(e["kind"], u))), " ")
        made = F.transform("found", lambda e: F.struct(e["text"].alias("text"), e["kind"].alias("kind"), whole_new(e).alias("new")))
        new = F.transform(made, lambda e: dressed(e["kind"], e["text"], e["new"]))
        between = F.filter("parts", lambda p, i: i % 2 == 0)
        whole = F.array_join(F.flatten(F.zip_with(between, new, lambda g, n: F.filter(F.array(g, n), lambda x: x.isNotNull()))), "")
        out = found.withColumn("row", F.when(F.col("found").isNotNull(), F.xxhash64(text))).withColumn(text_of, F.when(F.col("found").isNotNull(), whole).otherwise(text))
        return out.withColumn("kinds", F.coalesce(F.transform("found", lambda e: e["kind"]), F.array().cast("array<string>"))).withColumn("units", _units(F.col("found"))).drop("parts", "found", "turns")

    def shaped(rows: DataFrame) -> DataFrame:
        names = [c for c in docs.columns if c not in ("n_entities", "kinds")]
        return rows.select(*(F.col(own[docs.columns.index(c)]).alias(c) for c in names), F.size("kinds").alias("n_entities"), "kinds")

    # the texts are searched once: the collision check reads what was found on the way
    first = written(replaced(source, lambda kind, u: F.lit(1)), "surrogates")
    each = first.filter("units is not null").select("row", F.explode("units").alias("e")).select("row", "e.kind", "e.who")
    again = collisions(written(each.select("kind", "who").distinct(), "entities"), key)
    if not again.take(1):
        return shaped(first)
    # once more for the texts that hold such an entity, with the turns of theirs; the others stay as they are
    turns = each.distinct().join(again, ["kind", "who"]).groupBy("row").agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws("\x1e", "kind", "who"), "turn"))).alias("turns"))
    turns = written(turns.withColumnRenamed("row", "of"), "turns")
    marked = source.join(turns, F.xxhash64(text) == F.col("of")).drop("of")
    redone = replaced(marked, lambda kind, u: F.coalesce(F.element_at(F.col("turns"), F.concat_ws("\x1e", kind, u)), F.lit(1)))
    # a text without entities whose hash is that of a marked one stays in the first table, with a null row
    kept = first.join(turns.select("of"), F.col("row") == F.col("of"), "left_anti")
    return shaped(kept.unionByName(redone.filter("row is not null")))
