"""Personal data gets keyed, type-consistent surrogates. DataFrame functions only.

Kinds: e-mail addresses, IPv4 addresses, phone numbers, payment cards (checked by Luhn's rule, as long runs of digits often are harmless),
US social security numbers, account numbers (IBAN shape) and names after a form of address; a full name found that way is also replaced where it stands bare in
the same text. Dates of birth and names that never come with a form of address are out of scope.

Entities are what is the same for all ways to write something: digits of a number, an address in lower case, and of a name its given and its family name apart, so
that "Mr. John Smith", "Mr John Smith", "Mr Smith" and "Mrs Smith" share what they have in common over the whole corpus (coreference). Surrogates come
from an HMAC-SHA-256 of the kind, the entity and a try, under a secret key;
they keep script, gender, letter case, punctuation and lengths, and cards stay valid. Two entities that draw the same surrogate, or a
surrogate that is somebody's real value, draw again until none collide (distinctness). Names come from short lists first, then from
syllables, more of them with every try, so names stay names however many there are.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import let, settled

# Patterns by kind, in order of precedence at the same place; forms of address by gender; given names by gender and script.
PATTERNS = (
    ("email", r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9][A-Za-z0-9._%+-]*+@(?:[A-Za-z0-9-]+\.)+[A-Za-z]{2,}"),
    ("ip", r"(?=[0-9])(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![0-9]|\.[0-9])"),
    ("card", r"(?=[0-9]{4})(?<![0-9A-Za-z.-])[0-9]{4}(?:[ -]?[0-9]{4}){2}[ -]?[0-9]{1,7}(?![0-9A-Za-z])"),
    ("ssn", r"(?=[0-9]{3}-[0-9]{2}-)(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])"),
    ("phone", r"(?=[+(0-9])(?:(?<![0-9A-Za-z])\+[0-9]{1,3}[ .-]?\(?[0-9]{2,4}\)?(?:[ .-]?[0-9]{2,4}){2,3}(?![0-9]|\.[0-9])|(?<![0-9A-Za-z])\(?[0-9]{3}\)?[ .-][0-9]{3}[.-][0-9]{4}(?![0-9]))"),
    ("account", r"(?=[A-Z]{2}[0-9]{2})(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![0-9A-Za-z])"),
    ("name", r"(?=[MHFSГ])(?<!\p{L})(?:Mr|Mrs|Ms|Miss|Herr|Frau|Monsieur|Madame|Señor|Señora|Господин|Госпожа)\.? \p{Lu}\p{Ll}+(?: \p{Lu}\p{Ll}+)?"),
)
MALE = ("Mr", "Herr", "Monsieur", "Señor", "Господин")
NAMES = {
    ("m", "latin"): "Alan Bruno Carl David Edgar Felix Georg Henri Ivan Jorge Karl Luis Marco Nils Oscar Paul".split(),
    ("f", "latin"): "Alice Berta Clara Diana Elena Flora Greta Hanna Irene Julia Klara Laura Maria Nora Olga Petra".split(),
    ("m", "cyrillic"): "Андрей Борис Виктор Глеб Денис Егор Игорь Кирилл".split(),
    ("f", "cyrillic"): "Анна Вера Галина Дарья Елена Ирина Мария Ольга".split(),
}
SURNAMES = {
    ("m", "latin"): "Abel Berg Conrad Dahl Engel Frank Graf Hall Iversen Jansen Keller Lang Meyer Novak Olsen Price".split(),
    ("f", "latin"): "Abel Berg Conrad Dahl Engel Frank Graf Hall Iversen Jansen Keller Lang Meyer Novak Olsen Price".split(),
    ("m", "cyrillic"): "Белов Волков Громов Зайцев Козлов Лебедев Морозов Соколов".split(),
    ("f", "cyrillic"): "Белова Волкова Громова Зайцева Козлова Лебедева Морозова Соколова".split(),
}
#: Letters that the sixteen hexadecimal digits stand for in syllables, and how a name may end, by script and, for given names, gender.
SOUNDS = {"latin": ("bdfgklmnprstvzhj", "aeiouaeioaeiouae"), "cyrillic": ("бвгджзклмнпрстфх", "аеиоуаеиоаеиоуае")}
ENDS = {
    ("family", "latin"): "s n r l nd rt ck sen man berg dal ing ov ek in ard".split(),
    ("family", "cyrillic"): "ов ев ин ов ев ин ов ев ин ов ев ин ов ев ин ов".split(),
    ("m", "latin"): "n k s r l m rd nd rt lf ld ck st ns x rk".split(),
    ("f", "latin"): "na la ra ia ina ela ta da ssa ra lia nia ma tta ka sa".split(),
    ("m", "cyrillic"): "н л р м с й д т н л р м с й д т".split(),
    ("f", "cyrillic"): "на ла ра ия ина ма са та на ла ра ия ина ма са та".split(),
}
ANY = "|".join(f"(?:{p})" for _, p in PATTERNS)
#: Tries after which drawing is taken to hang: a kind whose forms are nearly all taken.
MOST_DRAWS = 60
#: Bytes of replacements up to which they are sent to every task, so that clean texts aren't searched again.
BROADCAST_BYTES = 48 << 20


def luhn(digits: Column) -> Column:
    """Whether a string of digits meets Luhn's rule."""
    return _luhn_sum(digits, 0) % 10 == 0


def _luhn_sum(digits: Column, shift: int) -> Column:
    """The weighted sum; shift 1: as if one more digit came after."""
    each = F.split(F.reverse(digits), "")
    worth = lambda c, i: F.when((i + shift) % 2 == 0, c.cast("int")).otherwise(c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0))
    return F.aggregate(F.transform(each, worth), F.lit(0), lambda a, x: a + x)


def _plain(raw: Column) -> Column:
    return F.regexp_replace(raw, "[^0-9]", "")


def kind_of(raw: Column) -> Column:
    """The kind of a match of ANY; null for runs of digits that only look like a card."""
    kind = F.lit(None).cast("string")
    for name, pattern in reversed(PATTERNS):
        kind = F.when(F.rlike(raw, F.lit(f"^(?:{pattern})$")), name).otherwise(kind)
    return F.when((kind == "card") & ~luhn(_plain(raw)), F.lit(None)).otherwise(kind)


def _masculine(family: Column) -> Column:
    """A Cyrillic family name without the ending that women's have."""
    return F.regexp_replace(family, "(?<=[оеёиы][вн])а$", "")


def entities_of(kind: Column, raw: Column) -> Column:
    """Array of (kind, entity): what is the same for all ways to write it. A name has its family name and, if written, its given name by gender."""
    plain = F.when(kind.isin("phone", "card", "ssn"), _plain(raw)).when(kind == "email", F.lower(raw)).when(kind == "account", F.regexp_replace(raw, " ", "")).otherwise(raw)
    one = lambda k, e: F.struct(k.alias("kind"), e.alias("entity"))
    words = F.split(raw, " ")
    given = F.when(F.rlike(raw, F.lit(f"^({'|'.join(MALE)})\\.? ")), F.lit("given_m")).otherwise(F.lit("given_f"))
    family = one(F.lit("family"), _masculine(F.element_at(words, -1)))
    return F.when(kind != "name", F.array(one(kind, plain))).when(F.size(words) > 2, F.array(one(given, words[1]), family)).otherwise(F.array(family))


def hmac(key: str, message: Column) -> Column:
    """HMAC-SHA-256 as 64 hexadecimal digits."""
    raw = key.encode() if len(key.encode()) <= 64 else hashlib.sha256(key.encode()).digest()
    block = raw.ljust(64, b"\0")
    pad = lambda x: F.lit(bytearray(b ^ x for b in block))
    return F.sha2(F.concat(pad(0x5C), F.unhex(F.sha2(F.concat(pad(0x36), message.cast("binary")), 256))), 256)


def _drawn_digits(hexes: Column, n: Column) -> Column:
    """n digits of a hash, the first not zero."""
    long = F.concat(hexes, F.sha2(hexes, 256))
    return F.concat(F.translate(F.substring(long, 1, 1), "0abcdef", "7123456"), F.substring(F.translate(long, "abcdef", "012345"), F.lit(2), n - 1))


def _number(hexes: Column, at: int) -> Column:
    """Six hexadecimal digits from the at-th on, as a number."""
    return F.conv(F.substring(hexes, at, 6), 16, 10).cast("long")


def _pick(names: list[str], hexes: Column, at: int) -> Column:
    return F.element_at(F.array(*map(F.lit, names)), (F.pmod(_number(hexes, at), F.lit(len(names))) + 1).cast("int"))


def _spoken(hexes: Column, script: str, ends: list[str], attempt: Column) -> Column:
    """A name of syllables, two and one more for every try."""
    consonants, vowels = SOUNDS[script]
    syllable = lambda i: F.concat(F.translate(F.substring(hexes, i * 2 + 1, F.lit(1)), "0123456789abcdef", consonants), F.translate(F.substring(hexes, i * 2 + 2, F.lit(1)), "0123456789abcdef", vowels))
    body = F.array_join(F.transform(F.sequence(F.lit(0), F.least(attempt + 1, F.lit(20))), syllable), "")
    return F.initcap(F.concat(body, _pick(ends, hexes, 50)))


def draw(key: str, kind: Column, entity: Column, attempt: Column) -> Column:
    """An entity's surrogate, in the entity's own form."""
    return let(hmac(key, F.concat_ws("|", kind, entity, attempt.cast("string"))), lambda hexes: _drawn(hexes, kind, entity, attempt))


def _drawn(hexes: Column, kind: Column, entity: Column, attempt: Column) -> Column:
    n = F.length(entity)
    body = F.concat(F.substring(entity, 1, 1), _drawn_digits(hexes, n - 2))
    card = F.concat(body, ((10 - _luhn_sum(body, 1) % 10) % 10).cast("string"))
    phone = F.concat(F.substring(entity, 1, 1), _drawn_digits(hexes, n - 1))
    byte = lambda i: F.pmod(_number(hexes, 1 + 6 * i), F.lit(254)) + 1
    ip = F.concat_ws(".", F.when(attempt < 4, F.lit(10)).otherwise(F.pmod(_number(hexes, 40), F.lit(223)) + 1), *(byte(i) for i in range(3)))
    local = F.translate(F.substring(hexes, F.lit(1), F.greatest(F.lit(8), F.least(F.lit(40), F.instr(entity, "@") - 1))), "0123456789abcdef", "ghjkmnpqrstvwxyz")
    account = F.concat(F.substring(entity, 1, 2), _drawn_digits(hexes, n - 2))
    cyrillic = F.rlike(entity, F.lit(r"\p{IsCyrillic}"))

    def name(script: str) -> Column:
        own = {part: F.when(attempt == 0, _pick(pool, hexes, 30)).otherwise(_spoken(hexes, script, ENDS[part, script], attempt)) for part, pool in (("m", NAMES["m", script]), ("f", NAMES["f", script]), ("family", SURNAMES["m", script]))}
        return F.when(kind == "given_m", own["m"]).when(kind == "given_f", own["f"]).otherwise(own["family"])

    found = F.when(kind == "card", card).when(kind == "phone", phone).when(kind == "ssn", phone).when(kind == "ip", ip).when(kind == "email", F.concat(local, F.lit("@example.org"))).when(kind == "account", account)
    return found.otherwise(F.when(cyrillic, name("cyrillic")).otherwise(name("latin")))


def surrogates(entities: DataFrame, key: str) -> DataFrame:
    """(kind, entity, surrogate) for distinct (kind, entity): no two of a kind share one, and none is an entity itself.

    Of those that draw the same one, the least entity has it; only the others draw again, and what has been given out stays.
    """
    entities = settled(entities.select("kind", "entity"))
    real = entities.select("kind", F.col("entity").alias("surrogate"))
    given, left = entities.limit(0).withColumn("surrogate", F.lit("")), entities
    for attempt in range(MOST_DRAWS):
        drawn = settled(left.select("kind", "entity", draw(key, F.col("kind"), F.col("entity"), F.lit(attempt)).alias("surrogate")))
        free = drawn.join(real, ["kind", "surrogate"], "left_anti")
        if attempt:
            free = free.join(given, ["kind", "surrogate"], "left_anti")
        won = settled(free.groupBy("kind", "surrogate").agg(F.min("entity").alias("entity")).select("kind", "entity", "surrogate"))
        given = given.unionByName(won) if attempt else won
        left = settled(left.join(won, ["kind", "entity"], "left_anti"))
        if left.isEmpty():
            return given
    raise RuntimeError("surrogates still collide")


def written(kind: Column, raw: Column, surrogate: Column) -> Column:
    """The surrogate in the form of an occurrence: digits and letters replace the raw text's own, its spaces and marks stay."""

    def put(acc: Column, c: Column) -> Column:
        own = F.rlike(c, F.lit("[0-9A-Za-z]"))
        return F.struct((acc["i"] + own.cast("int")).alias("i"), F.concat(acc["out"], F.when(own, F.substring(surrogate, acc["i"], F.lit(1))).otherwise(c)).alias("out"))

    spaced = F.aggregate(F.split(raw, ""), F.struct(F.lit(1).alias("i"), F.lit("").alias("out")), put, lambda a: F.concat(a["out"], F.substring(surrogate, a["i"], F.length(surrogate))))
    loud = (F.upper(raw) == raw) & (kind == "email")
    return F.when(kind.isin("phone", "card", "ssn", "account"), spaced).when(loud, F.upper(surrogate)).otherwise(surrogate)


def _renamed(raw: Column, drawn: Column) -> Column:
    """A name with its form of address as it is and its words replaced; drawn: the surrogates in order."""
    words = F.split(raw, " ")
    womanly = F.rlike(F.element_at(words, -1), F.lit("[оеёиы][вн]а$")) & F.rlike(F.element_at(drawn, -1), F.lit("[вн]$"))
    return F.concat(words[0], F.lit(" "), F.array_join(drawn, " "), F.when(womanly, F.lit("а")).otherwise(F.lit("")))


def _bare(name: Column) -> Column:
    """A full name without its form of address; null for a family name alone."""
    return F.when(F.size(F.split(name, " ")) > 2, F.regexp_replace(name, "^[^ ]+ ", ""))


def replace_entities(documents: DataFrame, key: str) -> DataFrame:
    """Every row with its own columns, surrogates in the text, and _entities: array of (nth, kind) of what was replaced, empty for clean rows.

    Null and empty texts stay as they are; repeated rows each come back, alike; a column named _entities is replaced. Bare repeats of a
    full name aren't entries of _entities.
    """
    columns = [c for c in documents.columns if c != "_entities"]
    numbered = documents.select(*columns).toDF(*(f"c{i}" for i in range(len(columns))))  # no column's own name can clash from here on
    place = f"c{columns.index('text')}"
    text = F.col(place)
    prints = [F.xxhash64(text).alias("_h1"), F.hash(text).alias("_h2")]
    rows = numbered.where(text.isNotNull()).select(text, F.posexplode(F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).alias("nth", "raw")).select(*prints, "nth", "raw")
    rows = rows.withColumn("kind", kind_of(F.col("raw"))).where("kind IS NOT NULL").distinct()
    parts = settled(rows.select("_h1", "_h2", "nth", "raw", "kind", F.posexplode(entities_of(F.col("kind"), F.col("raw"))).alias("i", "e")).select("_h1", "_h2", "nth", "raw", F.col("kind").alias("sort"), "i", "e.*"))
    table = surrogates(parts.select("kind", "entity").distinct(), key)
    drawn = parts.join(table, ["kind", "entity"]).groupBy("_h1", "_h2", "nth", "raw", "sort").agg(F.transform(F.array_sort(F.collect_list(F.struct("i", "surrogate"))), lambda x: x["surrogate"]).alias("drawn"))
    new = F.when(F.col("sort") == "name", _renamed(F.col("raw"), F.col("drawn"))).otherwise(written(F.col("sort"), F.col("raw"), F.col("drawn")[0]))
    entry = drawn.select("_h1", "_h2", F.struct("nth", F.col("sort").alias("kind"), new.alias("new"), F.when(F.col("sort") == "name", _bare(F.col("raw"))).alias("bare")).alias("e"))
    per_text = settled(entry.groupBy("_h1", "_h2").agg(F.array_sort(F.collect_set("e")).alias("_e")))
    size = per_text.agg(F.coalesce(F.sum(F.size("_e") * 100 + F.lit(60)), F.lit(0))).first()[0]
    none = F.lit([]).cast("array<struct<nth:int,kind:string>>")
    keyed = numbered.withColumns({"_h1": prints[0], "_h2": prints[1]})

    def finished(joined: DataFrame) -> DataFrame:
        found = F.col("_e")
        entries = F.map_from_entries(F.transform(found, lambda e: F.struct(e["nth"], e["new"])))
        names = F.array_distinct(F.transform(F.filter(found, lambda e: e["bare"].isNotNull()), lambda e: F.struct(e["bare"].alias("old"), _bare(e["new"]).alias("new"))))
        bare = lambda piece: F.aggregate(F.col("_names"), piece, lambda acc, x: F.regexp_replace(acc, F.concat(F.lit(r"(?<!\p{L})"), x["old"], F.lit(r"(?!\p{L})")), x["new"]))
        between, whole = F.split(text, ANY, -1), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))
        pieces = F.zip_with(between, F.transform(whole, lambda m, i: F.coalesce(F.col("_news")[i], m)), lambda b, m: F.concat(F.when(F.size("_names") > 0, bare(b)).otherwise(b), F.coalesce(m, F.lit(""))))
        replaced = F.when(found.isNotNull(), F.array_join(pieces, "")).otherwise(text)
        listed = F.coalesce(F.transform(found, lambda e: e.dropFields("new", "bare")), none)
        return joined.withColumns({"_news": entries, "_names": names}).select(*((replaced if c == place else F.col(c)).alias(name) for c, name in zip(numbered.columns, columns, strict=True)), listed.alias("_entities"))

    if size <= BROADCAST_BYTES:
        return finished(keyed.join(F.broadcast(per_text), ["_h1", "_h2"], "left"))
    some = F.coalesce(F.rlike(text, F.lit(ANY)), F.lit(False))
    clean = numbered.where(~some).select(*(F.col(c).alias(name) for c, name in zip(numbered.columns, columns, strict=True)), none.alias("_entities"))
    return finished(keyed.where(some).join(per_text, ["_h1", "_h2"], "left")).unionByName(clean)


def counts(entities: Column) -> list[Column]:
    """A count for each kind."""
    return [F.size(F.filter(entities, lambda e: e["kind"] == k)).cast("long").alias(f"n_{k}") for k, _ in PATTERNS]
