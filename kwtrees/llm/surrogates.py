"""Personal data replaced by surrogates. DataFrame and SQL functions only.

Entities (e-mail addresses, telephone and card numbers, IP addresses of both kinds,
bank account numbers, social security numbers, names after a form of address) get
keyed replacements of their own type: numbers keep their punctuation, addresses
their shape, cards and accounts valid check digits, names the gender of the form of
address and the script they are written in. All mentions of an entity, however
written, get one surrogate; the distinct entities are gathered and checked, so that
no two share a surrogate and none gets the value of another real entity. Only those
in conflict are drawn again, names and mail hosts from a space that each draw makes
larger.

Within a document, a form of address with a family name only is the person whom the
document names in full with this family name, gender and script (the first in
alphabetical order, if several); and the parts of a person's name are replaced
where they stand alone, too.

Defined cases: null text stays null and has no entity; repeated rows and copies
get the same replacements; a text without entities is returned as it is; an
empty table gives an empty result.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import common as C

#: Draws after which entities still in conflict are an error.
MAX_DRAWS = 32
#: Entities (about 100 bytes each) up to which their table may be broadcast.
BROADCAST_ENTITIES = 200_000

# The entities' patterns, forms of address and given names.
EMAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}"
IP = r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![0-9]|\.[0-9])"
CARD = r"(?<![0-9])[3-6][0-9]{3}(?:[ -]?[0-9]{4}){3}(?![0-9])"
IP6 = r"(?<![0-9A-Za-z:.])(?=[0-9A-Fa-f]{0,4}:[0-9A-Fa-f:])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6}|::(?:[0-9A-Fa-f]{1,4}:){0,6}[0-9A-Fa-f]{1,4})(?![0-9A-Za-z:])"
IBAN = r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![0-9A-Za-z])"
SSN = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
PHONE = r"(?<![0-9A-Za-z])(?:\+[0-9]{1,3}[ .-]?)?(?:\([0-9]{2,4}\)|[0-9]{3})[ .-]?[0-9]{3}[ .-][0-9]{4}(?![0-9])"
# Numbers of other countries' layouts: with a country code, and with the 0 of a long-distance call (not dates).
_EIGHT = r"(?=(?:[^0-9\n]{0,3}[0-9]){8,15}(?![0-9]))"
PHONE_ABROAD = r"(?<![0-9A-Za-z+])" + _EIGHT + r"(?:\+[1-9][0-9]{0,2}|00[1-9][0-9]{0,2}(?=[ ./-]))(?:[ ./-]{0,2}(?:\([0-9]{1,5}\)|[0-9]{1,12})){1,6}(?![0-9])"
PHONE_HOME = r"(?<![0-9A-Za-z.,+/-])(?![0-9]{1,2}[ ./-][0-9]{1,2}[ ./-](?:19|20)[0-9]{2}(?![0-9]))" + _EIGHT + r"(?:0[1-9](?:\.[0-9]{2}){4}|(?:\(0[1-9][0-9]{0,4}\) ?|0[1-9][0-9]{0,4} ?[ /-] ?)[0-9]{2,8}(?:[ -][0-9]{2,6}){0,4})(?![0-9])"
MALE_TITLES = ("Mr", "Herr", "Monsieur", "M", "Señor", "Sr", "Господин", "Κύριος")
FEMALE_TITLES = ("Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Señora", "Sra", "Госпожа", "Κυρία")
GIVEN = {
    ("latin", "m"): ("Adam", "Bruno", "Carl", "David", "Emil", "Felix", "Henri", "Ivan", "Jonas", "Leon", "Marco", "Oscar"),
    ("latin", "f"): ("Anna", "Bella", "Clara", "Diana", "Elena", "Flora", "Helen", "Irene", "Julia", "Laura", "Maria", "Olivia"),
    ("cyrillic", "m"): ("Антон", "Борис", "Виктор", "Денис", "Егор", "Иван", "Кирилл", "Максим"),
    ("cyrillic", "f"): ("Анна", "Вера", "Дарья", "Елена", "Ирина", "Мария", "Нина", "Ольга"),
    ("greek", "m"): ("Ανδρέας", "Γιώργος", "Δημήτρης", "Κώστας", "Νίκος", "Πέτρος", "Σπύρος", "Χρήστος"),
    ("greek", "f"): ("Άννα", "Βασιλική", "Δήμητρα", "Ελένη", "Ιωάννα", "Κατερίνα", "Μαρία", "Σοφία"),
}
SYLLABLES = {
    "latin": ("ba", "del", "fin", "gar", "hol", "kem", "lor", "mar", "nis", "per", "rud", "sel", "tam", "vor", "wen", "zil"),
    "cyrillic": ("ба", "вел", "гор", "дан", "жил", "кор", "лев", "мар", "нов", "пет", "рад", "сел", "тар", "фил", "хол", "шин"),
    "greek": ("βα", "γαρ", "δελ", "ζορ", "θαν", "καλ", "λαμ", "μαρ", "νικ", "παπ", "ραλ", "σαρ", "ταμ", "φιλ", "χαρ", "ψαρ"),
}
#: Lower-case words and academic degrees that may stand before a part of a name.
PARTICLES = ("von", "vom", "van", "der", "den", "dem", "de", "del", "della", "di", "da", "do", "dos", "das", "du", "la", "las", "le", "los", "el", "al", "bin", "ibn", "bint", "ben", "ter", "ten", "zu", "zum", "zur", "af", "av", "y", "e")
DEGREES = ("Dr", "Prof", "Dipl", "Ing", "med", "phil", "jur", "rer", "nat")
_TITLE = "(?:" + "|".join((*MALE_TITLES, *FEMALE_TITLES)) + ")"
_LETTERS = r"[\p{L}\p{M}]*+"
_PART = (rf"(?!{_TITLE}\.? \p{{Lu}})(?:(?:" + "|".join(PARTICLES) + r") |(?:" + "|".join(DEGREES) + r")\. ?|\p{Lu}\. ?(?=\p{Ll}{0,5} ?\p{Lu}))*"
         rf"(?!{_TITLE}\.? \p{{Lu}})(?:[dl]['’]|(?:al|el|ben|bin)-)?\p{{Lu}}{_LETTERS}(?:['’]\p{{Lu}}{_LETTERS}|[-‐‑]\p{{L}}{_LETTERS})*+")
_NAME = rf"(?<![\p{{L}}\p{{N}}]){_TITLE}\.? {_PART}(?: {_PART})*"
#: Before and behind each run of letters.
_WORD_EDGE = r"(?<=[\p{L}\p{M}'’-])(?![\p{L}\p{M}'’-])|(?<![\p{L}\p{M}'’-])(?=[\p{L}\p{M}'’-])"
PATTERN = "|".join((EMAIL, IP, IP6, IBAN, CARD, SSN, PHONE, PHONE_ABROAD, PHONE_HOME, _NAME))


def kind(hit: Column) -> Column:
    whole = lambda p: hit.rlike(f"^(?:{p})$")
    return F.when(F.instr(hit, "@") > 0, "email").when(whole(IP), "ip").when(whole(IP6), "ip6").when(whole(IBAN), "iban").when(whole(CARD), "card").when(whole(SSN), "ssn").when(hit.rlike(r"^[+(0-9]"), "phone").otherwise("name")


def bare_name(hit: Column) -> Column:
    """The name without its form of address."""
    return F.regexp_replace(hit, r"^\S+ ", "")


def canonical(hit: Column, what: Column) -> Column:
    """One form for all mentions of an entity. A name carries its gender and
    script: ``m:latin:anna berg``."""
    gender = F.when(hit.rlike("^(?:" + "|".join(FEMALE_TITLES) + r")\.? "), "f").otherwise("m")
    script = F.when(hit.rlike(r"\p{IsCyrillic}"), "cyrillic").when(hit.rlike(r"\p{IsGreek}"), "greek").otherwise("latin")
    digits = F.regexp_replace(hit, "[^0-9]", "")
    return F.when(what.isin("email", "ip", "ip6"), F.lower(hit)).when(what == "iban", F.regexp_replace(hit, " ", "")).when(what == "name", F.concat_ws(":", gender, script, F.lower(bare_name(hit)))).otherwise(digits)


def _number(hexes: Column, at, width: int, modulo: int) -> Column:
    return F.pmod(F.conv(F.substr(hexes, F.lit(at) if isinstance(at, int) else at, F.lit(width)), 16, 10).cast("long"), F.lit(modulo))


def _digits(value: Column, hexes: Column) -> Column:
    """The value's length in keyed digits, the first kept from being 0."""
    drawn = F.transform(F.sequence(F.lit(1), F.length(value)), lambda i: (F.pmod(F.ascii(F.substr(hexes, i, F.lit(1))) * 7 + F.ascii(F.substr(hexes, i + 40, F.lit(1))), F.lit(10)) + F.when(i == 1, 0).otherwise(0)).cast("string"))
    return F.array_join(drawn, "")


def _luhn(head: Column) -> Column:
    """The digits with their check digit behind."""
    n = F.length(head)
    total = F.aggregate(F.sequence(F.lit(1), n), F.lit(0), lambda a, i: a + F.when(F.pmod(n - i, F.lit(2)) == 0, _cross(F.substr(head, i, F.lit(1)).cast("int") * 2)).otherwise(F.substr(head, i, F.lit(1)).cast("int")))
    return F.concat(head, F.pmod(10 - F.pmod(total, F.lit(10)), F.lit(10)).cast("string"))


def _checked(country: Column, body: Column) -> Column:
    """An account number with its two check digits: 98 less the remainder by 97 of
    the number with the country behind, letters counting from 10."""
    turned = F.concat(body, country, F.lit("00"))
    value = lambda c: F.when(c.rlike("[0-9]"), F.ascii(c) - 48).otherwise(F.ascii(c) - 55)
    rest = F.aggregate(F.split(turned, ""), F.lit(0), lambda a, c: F.when(c == "", a).otherwise(F.pmod(a * F.when(c.rlike("[0-9]"), 10).otherwise(100) + value(c), F.lit(97))).cast("int"))
    return F.concat(country, F.lpad((98 - rest).cast("string"), 2, "0"), body)


def _cross(x: Column) -> Column:
    return F.when(x > 9, x - 9).otherwise(x).cast("int")


def surrogate(what: Column, value: Column, draw: Column, key: str) -> Column:
    """The draw-th keyed surrogate of an entity, in canonical form."""
    hexes = F.sha2(F.concat_ws("\x1f", F.lit(key), what, value, draw.cast("string")).cast("binary"), 512)
    letters = F.transform(F.sequence(F.lit(1), F.instr(value, "@") - 1), lambda i: F.when(F.substr(value, i, F.lit(1)).rlike("[a-z]"), F.chr(97 + F.pmod(F.ascii(F.substr(hexes, F.pmod(i, F.lit(60)) + 1, F.lit(1))) * 11 + F.ascii(F.substr(hexes, F.pmod(i, F.lit(60)) + 41, F.lit(1))), F.lit(26))))
                          .when(F.substr(value, i, F.lit(1)).rlike("[0-9]"), F.pmod(F.ascii(F.substr(hexes, F.pmod(i, F.lit(60)) + 21, F.lit(1))) * 3 + F.ascii(F.substr(hexes, F.pmod(i, F.lit(60)) + 51, F.lit(1))), F.lit(10)).cast("string")).otherwise(F.substr(value, i, F.lit(1))))
    email = F.concat(F.array_join(letters, ""), F.lit("@host"), F.when(draw == 0, _number(hexes, 100, 6, 100_000)).otherwise(_number(hexes, 90, 13, 10**14)).cast("string"), F.lit(".example"))
    ip6 = F.array_join(F.transform(F.sequence(F.lit(1), F.length(value)), lambda i: F.when(F.substr(value, i, F.lit(1)) == ":", ":").otherwise(F.substr(hexes, i, F.lit(1)))), "")
    body = F.array_join(F.transform(F.sequence(F.lit(5), F.length(value)), lambda i: F.when(F.substr(value, i, F.lit(1)).rlike("[0-9]"), F.pmod(F.ascii(F.substr(hexes, i, F.lit(1))) * 7 + F.ascii(F.substr(hexes, i + 40, F.lit(1))), F.lit(10)).cast("string")).otherwise(F.chr(65 + F.pmod(F.ascii(F.substr(hexes, i, F.lit(1))) * 11 + F.ascii(F.substr(hexes, i + 40, F.lit(1))), F.lit(26))))), "")
    iban = _checked(F.substr(value, F.lit(1), F.lit(2)), body)
    ip = F.concat_ws(".", *((_number(hexes, 1 + 4 * i, 4, 223 if i == 0 else 254) + 1).cast("string") for i in range(4)))
    digits = _digits(value, hexes)
    card = _luhn(F.concat(F.substr(value, F.lit(1), F.lit(1)), F.substr(digits, F.lit(2), F.length(value) - 2)))
    area = (_number(hexes, 1, 6, 8) + 2).cast("string")
    n = F.length(value)
    phone = F.when(n >= 10, F.concat(F.substr(value, F.lit(1), n - 10), area, F.substr(digits, n - 8, F.lit(9)))).otherwise(digits)
    gender, script = F.split(value, ":")[0], F.split(value, ":")[1]
    name = F.lit(None).cast("string")
    for (s, g), names in GIVEN.items():
        given = F.element_at(F.array(*map(F.lit, names)), (_number(hexes, 1, 6, len(names)) + 1).cast("int"))
        syllables = F.array(*map(F.lit, SYLLABLES[s]))
        # four syllables, and one more with every draw
        family = F.initcap(F.array_join(F.transform(F.sequence(F.lit(0), F.least(draw, F.lit(24)) + 3), lambda i: F.element_at(syllables, (_number(hexes, 9 + 4 * i, 4, len(SYLLABLES[s])) + 1).cast("int"))), ""))  # noqa: B023
        two = F.instr(value, " ") > 0
        name = F.when((gender == g) & (script == s), F.concat_ws(":", F.lit(g), F.lit(s), F.lower(F.when(two, F.concat_ws(" ", given, family)).otherwise(family)))).otherwise(name)
    return F.when(what == "email", email).when(what == "ip", ip).when(what == "ip6", ip6).when(what == "iban", iban).when(what == "card", card).when(what == "name", name).when(what == "phone", phone).otherwise(digits)


def rendered(hit: Column, what: Column, value: Column) -> Column:
    """A canonical surrogate in the form of the mention it replaces."""
    put = F.aggregate(F.split(hit, ""), F.struct(F.lit("").alias("out"), F.lit(1).alias("at")),
                      lambda a, c: F.struct(F.concat(a["out"], F.when(c.rlike("^[0-9]$"), F.substr(value, a["at"], F.lit(1))).otherwise(c)).alias("out"), (a["at"] + F.when(c.rlike("^[0-9]$"), 1).otherwise(0)).alias("at")), lambda a: a["out"])
    full = F.split(value, ":")[2]
    name = F.when(F.instr(bare_name(hit), " ") > 0, full).otherwise(F.element_at(F.split(full, " "), -1))
    titled = F.concat(F.regexp_extract(hit, r"^(\S+ )", 1), F.when(bare_name(hit) == F.upper(bare_name(hit)), F.upper(name)).otherwise(F.initcap(name)))
    upper = hit == F.upper(hit)
    return F.when(what == "name", titled).when(what == "email", F.when(upper, F.upper(value)).otherwise(value)).when(what.isin("ip", "ip6"), F.when(upper & hit.rlike("[A-Z]"), F.upper(value)).otherwise(value)).when(what == "iban", _spaced(hit, value)).otherwise(put)


def _spaced(hit: Column, value: Column) -> Column:
    """The value's characters in the places of the mention's, spaces kept."""
    got = F.aggregate(F.split(hit, ""), F.struct(F.lit("").alias("out"), F.lit(1).alias("at")),
                      lambda a, c: F.struct(F.concat(a["out"], F.when(c.isin(" ", ""), c).otherwise(F.substr(value, a["at"], F.lit(1)))).alias("out"), (a["at"] + F.when(c.isin(" ", ""), 0).otherwise(1)).alias("at")), lambda a: a["out"])
    return got


def draw(entities: DataFrame, key: str) -> DataFrame:
    """entities: what, value (distinct). Adds each one's surrogate, after the
    checks: no surrogate twice in a type, none the value of a real entity."""
    parts = int(entities.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    drawn = lambda n: surrogate(F.col("what"), F.col("value"), n, key)
    # dealt over a set number of tasks, since a draw is work and its rows are few bytes
    now = C.materialize(entities.repartition(parts, "what", "value").select("what", "value", F.lit(0).alias("draw"), drawn(F.lit(0)).alias("surrogate")), "surrogates")
    real = now.select(F.col("what"), F.col("value").alias("surrogate"), F.lit(True).alias("real"))
    for _ in range(MAX_DRAWS):
        shared = now.groupBy("what", "surrogate").agg(F.min("value").alias("first"), F.count("*").alias("n")).join(real, ["what", "surrogate"], "left").where((F.col("n") > 1) | F.col("real"))
        shared = C.materialize(shared, "conflicts")
        if shared.isEmpty():
            return now.select("what", "value", "surrogate")
        again = now.join(shared, ["what", "surrogate"], "left").withColumn("lost", F.coalesce(F.col("real") | (F.col("value") > F.col("first")), F.lit(False)))
        again = again.select("what", "value", (F.col("draw") + F.col("lost").cast("int")).alias("draw"), "surrogate", "lost")
        now = C.materialize(again.select("what", "value", "draw", F.when(F.col("lost"), drawn(F.col("draw"))).otherwise(F.col("surrogate")).alias("surrogate")), "surrogates")
    raise RuntimeError("surrogates still in conflict; use another key or widen the formats")


def replace(docs: DataFrame, key: str) -> DataFrame:
    """doc_id, text with surrogates, n_entities (mentions replaced) and the
    distinct types met, for every row of docs."""
    rows = docs.select(F.col("doc_id").cast("long").alias("doc_id"), F.col("text").cast("string").alias("text"))
    rows = rows.withColumn("hits", F.regexp_extract_all("text", F.lit(PATTERN), F.lit(0)))
    found = C.materialize(rows.where(F.size("hits") > 0).withColumn("text_key", F.sha2(F.col("text").cast("binary"), 256)), "mentions")
    named = lambda h: F.struct(kind(h).alias("what"), canonical(h, kind(h)).alias("value"))
    each = found.select("text_key", F.explode(F.array_distinct("hits")).alias("hit")).distinct()
    each = C.materialize(each.select("text_key", "hit", named(F.col("hit")).alias("e")).select("text_key", "hit", "e.*"), "mentions-by-text")
    each = C.materialize(_persons(each), "mentions-of-persons")
    table = C.materialize(draw(each.select("what", "value").distinct(), key), "surrogate-table")
    table = F.broadcast(table) if table.count() <= BROADCAST_ENTITIES else table
    each = each.join(table, ["what", "value"])
    mentions = each.select("text_key", F.struct("hit", rendered(F.col("hit"), F.col("what"), F.col("surrogate")).alias("new"), "what").alias("p"))
    maps = mentions.groupBy("text_key").agg(F.collect_list("p").alias("p")).select("text_key", F.map_from_entries(F.transform("p", lambda x: F.struct(x["hit"], x["new"]))).alias("to"), F.array_sort(F.array_distinct(F.transform("p", lambda x: x["what"]))).alias("types"))
    found = found.withColumn("parts", F.split("text", PATTERN, -1)).join(maps, "text_key").join(_alone(each), "text_key", "left")
    between = F.when(F.col("alone").isNull(), F.col("parts")).otherwise(F.transform("parts", lambda p: F.array_join(F.transform(F.split(p, _WORD_EDGE, -1), lambda w: F.coalesce(F.element_at("alone", w), w)), "")))
    found = found.withColumn("parts", between)
    glued = F.concat(F.array_join(F.transform("hits", lambda h, i: F.concat(F.element_at("parts", i + 1), F.element_at("to", h))), ""), F.element_at("parts", -1))
    changed = found.select("doc_id", glued.alias("text"), F.size("hits").alias("n_entities"), "types")
    same = rows.where(F.col("text").isNull() | (F.size("hits") == 0)).select("doc_id", "text", F.lit(0).alias("n_entities"), F.array().cast("array<string>").alias("types"))
    return changed.unionByName(same)


def _persons(each: DataFrame) -> DataFrame:
    """Mentions with a family name only, as the person whom their text names in
    full. Full names are gathered by text, gender, script and family name."""
    head, name = F.substring_index("value", ":", 2), F.split("value", ":")[2]
    full = each.where((F.col("what") == "name") & (F.instr(name, " ") > 0)).groupBy(F.col("text_key").alias("k"), F.concat_ws(":", head, F.element_at(F.split(name, " "), -1)).alias("short")).agg(F.min("value").alias("whole"))
    short = F.when((F.col("what") == "name") & (F.instr(name, " ") == 0), F.col("value"))
    return each.join(full, (F.col("text_key") == F.col("k")) & (short == F.col("short")), "left").select("text_key", "hit", "what", F.coalesce("whole", "value").alias("value"))


def _alone(each: DataFrame) -> DataFrame:
    """text_key, alone: what stands for the parts of its persons' names where they
    stand alone (capitalised words of two letters or more)."""
    new = F.split(F.split("surrogate", ":")[2], " ")
    words = F.filter(F.split(F.regexp_replace(bare_name(F.col("hit")), "[.]", " "), " "), lambda w: w.rlike(r"^\p{Lu}[\p{L}\p{M}'’-]+$") & ~w.isin(*DEGREES))
    rows = each.where("what = 'name'").select("text_key", words.alias("w"), new.alias("new"))
    rows = rows.select("text_key", F.size("w").alias("n"), "new", F.posexplode("w").alias("at", "word"))
    put = F.initcap(F.when(F.col("at") == F.col("n") - 1, F.element_at("new", -1)).otherwise(F.element_at("new", 1)))
    one = rows.select("text_key", "word", F.when(F.col("word") == F.upper("word"), F.upper(put)).otherwise(put).alias("put")).groupBy("text_key", "word").agg(F.min("put").alias("put"))
    return one.groupBy("text_key").agg(F.map_from_entries(F.collect_list(F.struct("word", "put"))).alias("alone"))


def op8_surrogates(spark, sf_dir) -> DataFrame:
    return replace(C.table(spark, sf_dir, "documents"), key="kwtrees")
