"""Surrogates for personal data: keyed, of the same type and format, distinct for distinct entities, the same everywhere.

Mentions are first reduced to what they name (``plain``): country code and national digits of a phone number however it is set,
octets as numbers, addresses and names in small letters, names without titles. Numbers go through a keyed permutation
of the numbers of as many digits, addresses and the words of names take keyed pseudo-random forms. ``exceptions`` finds the
entities of the whole corpus whose forms meet, or are what another entity really has, and these move on to another attempt
until none is left. A name's words are entities of their own, so that a family name alone goes with the whole name; a
given name's form has the ending of the gender that the titles of all its mentions tell.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from hostrank.llm.common import cut, documents, let, numbered

MALE = ["Mr", "Herr", "Herrn", "Monsieur", "Señor", "Sr", "Господин", "Κύριος"]
FEMALE = ["Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Señora", "Sra", "Госпожа", "Κυρία"]
NEUTRAL = ["Dr", "Prof"]
GAP = r"[\x20\t\xA0]"
TITLE = "(?:" + "|".join([*MALE, *FEMALE, *NEUTRAL]) + r")(?![\p{L}\p{M}])\.?"
#: A field that holds a name: what stands after it needs no title.
FIELD = r"(?:[Nn]ame|NAME|[Nn]ombre|[Nn]om|Имя|Όνομα)\x20?:"
#: One title or several, with what parts them from the name.
TITLES = rf"(?:(?:{TITLE}|{FIELD}){GAP}++(?:(?:med|phil|jur|rer|nat|ing|habil|h\.{GAP}?c)\.{GAP}++)*+)++"
#: What may stand before and between the words of a name in small letters.
PARTICLE = "(?:von|vom|van|der|den|dem|ter|ten|zu|zur|zum|de|del|della|di|da|dos|das|do|du|des|la|las|los|le|y|bin|ibn|al|af|av)"
INITIAL = rf"\p{{Lu}}\.-?(?={GAP}*\p{{Lu}})"
#: Inner capitals, hyphens and apostrophes belong to the word, a possessive 's and a title do not.
WORD = rf"(?!{TITLE}(?:{GAP}|$))\p{{Lu}}[\p{{L}}\p{{M}}]*+(?:(?:['’](?!s(?![\p{{L}}\p{{M}}]))|[-‐‑])[\p{{L}}\p{{M}}]++)*+"
PART = rf"(?:{PARTICLE}{GAP}++)*+(?:{INITIAL}{GAP}*+)*+{WORD}"
CARD = r"(?<![0-9.+-])[0-9]{4}(?:[ -]?[0-9]{4}){2}[ -]?[0-9]{1,7}(?![0-9-])"
SSN = r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])"
IP = r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![0-9]|\.[0-9])"
#: A group of digits, after a space, dot or dash not the start of an address or social security number.
MORE = rf"(?:[ .-](?!{IP}|{SSN})|(?<=[0-9)]))[0-9]{{2,4}}"
#: +1 with its ten digits; other codes with three groups at least, and two more where no card or number with a point begins; two forms without a code.
PHONE = (
    r"\+1[ .-]?(?:\([0-9]{3}\)|[0-9]{3})[ .-]?[0-9]{3}[ .-]?[0-9]{4}(?![0-9])"
    rf"|\+[0-9]{{1,3}}[ .-]?\(?[0-9]{{2,4}}\)?(?:{MORE}){{2}}(?:(?![ -][0-9]{{1,4}}\.[0-9]|[ .-]{CARD}){MORE}){{0,2}}(?![0-9])"
    r"|\([0-9]{3}\) ?[0-9]{3}[ .-][0-9]{4}(?![0-9])|(?<![0-9.-])[0-9]{3}[ .-][0-9]{3}[ .-][0-9]{4}(?![0-9.-])"
)
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@(?:[A-Za-z0-9-]+\.){1,126}[A-Za-z]{2,}",
    "card": CARD,
    "ssn": SSN,
    "phone": PHONE,
    "ip": IP,
    "name": rf"(?<!\p{{L}}){TITLES}{PART}(?:{GAP}++{PART})*+",
}
KINDS = list(PATTERNS)
ANY = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: What every match of a kind holds: a quick test of the whole text before the exact one.
NEEDS = {"email": "@", "card": "[0-9]{4}", "ssn": "[0-9]{3}-", "phone": r"\+[0-9]|[0-9]{3}", "ip": r"[0-9]\.[0-9]", "name": f"(?:{TITLE}|{FIELD}){GAP}"}
HOLDS = "|".join(NEEDS[kind] for kind in KINDS)
#: Exceptions that are carried as a map in the plan at most; more go through a join.
MAP_LIMIT = 10_000


def kind_of(entity: Column) -> Column:
    """The first kind whose pattern is the whole entity."""
    out = F.lit(None).cast("string")
    for kind in reversed(KINDS):
        out = F.when(entity.rlike(rf"^(?:{PATTERNS[kind]})$"), F.lit(kind)).otherwise(out)
    return out


#: Calling codes of one and of two digits (fixed values); all others have three.
CODES = "1|7|2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]"


def national(entity: Column) -> Column:
    """Country code, a bar and the digits after it; numbers without a code are those of code 1."""
    digits = F.regexp_replace(entity, "[^0-9]", "")
    split = F.regexp_replace(digits, f"^({CODES}|[0-9]{{3}})", "$1|")
    return F.when(entity.startswith("+"), split).otherwise(F.concat(F.lit("1|"), digits))


def plain(entity: Column, kind: Column) -> Column:
    """The form in which mentions of one entity are equal."""
    octets = F.array_join(F.transform(F.split(entity, r"\."), lambda o: o.cast("int").cast("string")), ".")
    out = F.when(kind == "phone", national(entity)).when(kind.isin("card", "ssn"), F.regexp_replace(entity, "[^0-9]", ""))
    return out.when(kind == "ip", octets).when(kind == "name", F.lower(bare_name(entity))).otherwise(F.lower(entity))


def bare_name(entity: Column) -> Column:
    """The words of a name without its titles, one space between any two; initials are words."""
    return F.regexp_replace(F.regexp_replace(F.regexp_replace(entity, f"^{TITLES}", ""), rf"({INITIAL}){GAP}*", "$1 "), f"{GAP}+", " ")


def title_gender(entity: Column) -> Column:
    """m, f, or n where a name's titles tell none."""
    title = F.regexp_extract(entity, f"^({TITLES})", 1)
    has = lambda titles: title.rlike(r"(?<!\p{L})(?:" + "|".join(titles) + r")(?!\p{L})")
    return F.when(has(MALE), "m").when(has(FEMALE), "f").otherwise("n")


def roles(words: Column, gender: Column) -> Column:
    """kind and plain of each word of a name in small letters: given names by gender, the last one the family's; particles: null."""
    last = F.size(words) - 1
    return F.transform(words, lambda w, i: F.when(~w.rlike(f"^{PARTICLE}$"), F.struct(F.when(i == last, F.lit("family")).otherwise(F.concat(F.lit("given "), gender)).alias("kind"), w.alias("plain"))))


def number(key: str, *what: Column) -> Column:
    """A keyed pseudo-random number of 60 bits."""
    return F.conv(F.substring(F.sha2(F.concat_ws("\x1f", F.lit(key), *(w.cast("string") for w in what)), 256), 1, 15), 16, 10).cast("bigint")


def permuted(digits: Column, key: str, salt: Column) -> Column:
    """Another string of as many digits; different strings of one length stay different. Up to 36 digits; one digit alone is shifted."""
    n = F.length(digits)
    left = F.floor(n / 2).cast("int")
    size = lambda k: F.pow(F.lit(10.0), k).cast("bigint")
    start = F.struct(F.coalesce(F.substring(digits, F.lit(1), left).try_cast("bigint"), F.lit(0)).alias("a"), F.coalesce(F.substring(digits, left + 1, n - left).try_cast("bigint"), F.lit(0)).alias("b"))

    def turn(x: Column, k: int) -> Column:
        a = F.pmod(x["a"] + number(key, salt, n, F.lit(f"a{k}"), x["b"]), F.greatest(size(left), F.lit(1)))
        return let(a, lambda a: F.struct(a.alias("a"), F.pmod(x["b"] + number(key, salt, n, F.lit(f"b{k}"), a), size(n - left)).alias("b")))

    ends = let(let(let(start, lambda x: turn(x, 1)), lambda x: turn(x, 2)), lambda x: turn(x, 3))
    return let(ends, lambda x: F.concat(F.when(left > 0, F.lpad(x["a"].cast("string"), left, "0")).otherwise(""), F.lpad(x["b"].cast("string"), n - left, "0")))


def laid(digits: Column, shape: Column) -> Column:
    """The digits where ``shape`` has its own, all else as in ``shape``."""
    chars = F.split(shape, "")
    so_far = lambda i: F.length(F.regexp_replace(F.substring(shape, F.lit(1), i), "[^0-9]", ""))
    return F.array_join(F.transform(chars, lambda c, i: F.when(c.rlike("[0-9]"), F.substring(digits, so_far(i + 1), F.lit(1))).otherwise(c)), "")


def luhn(digits: Column) -> Column:
    """The check digit that makes digits and itself a valid card number."""
    n = F.length(digits)
    worth = F.transform(F.sequence(F.lit(1), n), lambda i: let(F.substring(digits, i, F.lit(1)).cast("int") * F.when((n - i) % 2 == 0, 2).otherwise(1), lambda d: F.when(d > 9, d - 9).otherwise(d)))
    return F.pmod(F.lit(10) - F.aggregate(worth, F.lit(0), lambda a, x: a + x) % 10, F.lit(10))


SYLLABLES = {
    "latin": (["ba", "ce", "di", "fo", "gu", "ha", "je", "ki", "lo", "mu", "na", "pe", "ri", "so", "tu", "va"], ["ron", "mik", "tas", "bert"], ["ra", "mila", "tina", "bella"], ["sen", "mar", "tov", "lind"]),
    "cyrillic": (["ба", "ве", "ди", "жо", "гу", "ха", "зе", "ки", "ло", "му", "на", "пе", "ри", "со", "ту", "ва"], ["рон", "мик", "тас", "берт"], ["ра", "мила", "тина", "белла"], ["сен", "мар", "тов", "линд"]),
    "greek": (["βα", "γε", "δι", "ζο", "θυ", "κα", "λε", "μι", "νο", "ξυ", "πα", "ρε", "σι", "το", "φυ", "χα"], ["ρος", "μης", "τας", "βος"], ["ρα", "μια", "τινα", "βη"], ["σεν", "μαρ", "τοφ", "λιν"]),
}


def name_word(word: Column, kind: Column, key: str, attempt: Column) -> Column:
    """A made-up name in the word's script, with an ending for the gender (for a family name, or one of unknown gender: neither)."""
    seed = number(key, kind, word, attempt)

    def made(n: Column, script: str) -> Column:
        body, male, female, both = SYLLABLES[script]
        pick = lambda names, shift: F.element_at(F.array(*(F.lit(x) for x in names)), (F.pmod(F.shiftright(n, shift), F.lit(len(names))) + 1).cast("int"))
        return F.concat(*(pick(body, 4 * i) for i in range(6)), F.when(kind == "given m", pick(male, 40)).when(kind == "given f", pick(female, 40)).otherwise(pick(both, 40)))

    return let(seed, lambda n: F.when(word.rlike(r"\p{IsCyrillic}"), made(n, "cyrillic")).when(word.rlike(r"\p{IsGreek}"), made(n, "greek")).otherwise(made(n, "latin")))


def form(kind: Column, what: Column, key: str, attempt: Column) -> Column:
    """What stands for an entity, as ``plain`` has it; for words of names, kind is one of ``roles``."""
    tried = attempt.cast("string")
    code, rest = F.substring_index(what, "|", 1), F.substring_index(what, "|", -1)
    phone = F.concat(code, F.lit("|"), permuted(rest, key, F.concat_ws(":", F.lit("phone"), code, tried)))
    head = F.substring(what, F.lit(1), F.length(what) - 1)
    check = F.substring(what, -1, 1).cast("int") - luhn(head)
    card = let(permuted(head, key, F.concat_ws(":", F.lit("card"), tried)), lambda h: F.concat(h, F.pmod(luhn(h) + check, F.lit(10)).cast("string")))
    ssn = permuted(what, key, F.concat_ws(":", F.lit("ssn"), tried))
    octets = F.split(what, r"\.")
    half = lambda i: octets[i].cast("bigint") * 256 + octets[i + 1].cast("bigint")
    turn = lambda x, k: let(F.pmod(x["a"] + number(key, F.lit("ip"), tried, F.lit(f"a{k}"), x["b"]), F.lit(65536)), lambda a: F.struct(a.alias("a"), F.pmod(x["b"] + number(key, F.lit("ip"), tried, F.lit(f"b{k}"), a), F.lit(65536)).alias("b")))
    ip = let(let(turn(F.struct(half(0).alias("a"), half(2).alias("b")), 1), lambda x: turn(x, 2)), lambda x: F.concat_ws(".", *((F.floor(x[h] / 256) if i == 0 else x[h] % 256).cast("string") for h in "ab" for i in (0, 1))))
    local, domain = F.substring_index(what, "@", 1), F.substring_index(what, "@", -1)
    hexa = lambda n, *parts: F.substring(F.sha2(F.concat_ws("\x1f", F.lit(key), *parts), 256), 1, n)
    email = F.concat(F.lit("u"), hexa(16, F.lit("local"), local, domain, tried), F.lit("@h"), hexa(12, F.lit("domain"), domain), F.lit(".example."), F.regexp_extract(domain, r"([a-z]+)$", 1))
    return F.when(kind == "phone", phone).when(kind == "card", card).when(kind == "ssn", ssn).when(kind == "ip", ip).when(kind == "email", email).otherwise(name_word(what, kind, key, attempt))


def surrogate(entity: Column, kind: Column, key: str, told: Callable[[Column], Column]) -> Column:
    """The form of an entity in the shape of its mention. Title, country code, separators, script and length of numbers are kept.

    ``told``: the number that ``exceptions`` has for a key, 0 for none.
    """
    own = plain(entity, kind)
    attempt = told(F.concat_ws(":", kind, own))

    def name() -> Column:
        gender = let(title_gender(entity), lambda g: F.when(g == "n", F.element_at(F.array(F.lit("n"), F.lit("m"), F.lit("f")), told(F.concat(F.lit("gender:"), own)) + 1)).otherwise(g))
        word = lambda r: let(F.concat_ws(":", r["kind"], r["plain"]), lambda k: F.initcap(name_word(r["plain"], r["kind"], key, told(k))))
        words = let(F.split(own, " "), lambda w: F.zip_with(roles(w, gender), F.split(bare_name(entity), " "), lambda r, shown: F.when(r.isNull(), shown).otherwise(word(r))))
        return F.concat(F.regexp_extract(entity, f"^({TITLES})", 1), F.array_join(words, " "))

    other = let(form(kind, own, key, attempt), lambda f: F.when(kind == "phone", laid(F.concat(F.when(entity.startswith("+"), F.substring_index(f, "|", 1)).otherwise(""), F.substring_index(f, "|", -1)), entity)).when(kind.isin("card", "ssn"), laid(f, entity)).otherwise(f))
    return F.when(kind == "name", name()).otherwise(other)


def mentions(text: Column) -> Column:
    return F.when(text.rlike(HOLDS), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).otherwise(F.array().cast("array<string>"))


def keys_of(entity: Column, kind: Column) -> Column:
    """All keys of exceptions that a mention may ask for."""
    words = F.split(plain(entity, kind), " ")
    in_role = lambda role: F.transform(words, lambda w: F.concat(F.lit(f"{role}:"), w))
    of_name = F.concat(F.array(F.concat(F.lit("gender:"), plain(entity, kind))), *(in_role(role) for role in ("given m", "given f", "given n", "family")))
    return F.when(kind == "name", of_name).otherwise(F.array(F.concat_ws(":", kind, plain(entity, kind))))


def exceptions(docs: DataFrame, key: str) -> DataFrame:
    """k, v: by ``kind:plain``, the attempt of the entities of the corpus that can't take their first form; by ``gender:name``, 1 (m) or 2 (f)
    for names that stand after a neutral title somewhere and after titles of one gender elsewhere.

    Of the entities that would share a form, or take the form that another really has, all but the first move on. Mentions are
    reduced to distinct entities before they are dealt out, so an entity that a third of all documents name costs no more
    than another.
    """
    mention = documents(docs).select(F.explode(mentions(F.col("text"))).alias("e")).groupBy("e").count().select("e", kind_of(F.col("e")).alias("kind"))
    known = cut(mention.select("kind", plain(F.col("e"), F.col("kind")).alias("plain"), F.when(F.col("kind") == "name", title_gender(F.col("e"))).alias("gender")).distinct())
    named = known.filter("kind = 'name'")
    tells = named.groupBy("plain").agg(F.array_sort(F.collect_set(F.when(F.col("gender") != "n", F.col("gender")))).alias("g"), F.max(F.col("gender") == "n").alias("open"))
    gender = cut(tells.filter(F.col("open") & (F.size("g") == 1) & F.col("plain").contains(" ")).select("plain", F.col("g")[0].alias("g")))
    whole = named.join(gender, "plain", "left").withColumn("gender", F.when(F.col("gender") == "n", F.coalesce("g", "gender")).otherwise(F.col("gender")))
    word = whole.select(F.explode(F.array_compact(roles(F.split("plain", " "), F.col("gender")))).alias("r")).select("r.kind", "r.plain")
    entity = cut(known.filter("kind <> 'name'").select("kind", "plain").union(word).distinct())
    # words of names are real whatever their part
    kind_in_text = F.when(F.col("kind").isin(*(k for k in KINDS if k != "name")), F.col("kind")).otherwise("name")
    real = entity.select(kind_in_text.alias("in_text"), F.col("plain").alias("form")).distinct().withColumn("real", F.lit(True))
    tried = entity.withColumn("attempt", F.lit(0))
    while True:
        formed = tried.withColumn("form", form(F.col("kind"), F.col("plain"), key, F.col("attempt"))).withColumn("in_text", kind_in_text)
        place = F.row_number().over(W.partitionBy("in_text", "form").orderBy("attempt", "plain", "kind"))
        judged = cut(formed.withColumn("place", place).join(real, ["in_text", "form"], "left").select("kind", "plain", "attempt", ((F.col("place") > 1) | F.coalesce("real", F.lit(False))).alias("again")))
        if judged.filter("again").isEmpty():
            moved = judged.filter("attempt > 0").select(F.concat_ws(":", "kind", "plain").alias("k"), F.col("attempt").alias("v"))
            return moved.union(gender.select(F.concat(F.lit("gender:"), "plain"), F.when(F.col("g") == "m", 1).otherwise(2)))
        tried = judged.select("kind", "plain", (F.col("attempt") + F.col("again").cast("int")).alias("attempt"))


def replace(docs: DataFrame, key: str = "surrogates-1") -> DataFrame:
    """doc_id, text with surrogates, n_entities and kinds (of the mentions in order, comma-joined); a row for each row of docs.

    A null text is an empty one. Texts without personal data come back as they are. Overlapping mentions: the leftmost,
    of several at one place the first kind of ``KINDS``. Other columns are left out.
    """
    odd = exceptions(docs, key)
    n_odd = odd.limit(MAP_LIMIT + 1).count()
    rows = documents(docs)
    if n_odd > MAP_LIMIT:  # each text's own exceptions, as a map
        rows = documents(numbered(docs.select("doc_id", "text")), "row")
        asked = rows.select("row", F.explode(F.array_distinct(mentions(F.col("text")))).alias("e")).withColumn("k", F.explode(keys_of(F.col("e"), kind_of(F.col("e"))))).select("row", "k").distinct()
        own = asked.join(odd, "k").groupBy("row").agg(F.collect_set(F.struct("k", "v")).alias("pairs"))
        rows = rows.join(own, "row", "left").withColumn("tries", F.coalesce(F.map_from_entries("pairs"), F.create_map().cast("map<string,int>")))
        told = lambda k: F.coalesce(F.try_element_at("tries", k), F.lit(0))
    elif n_odd:
        pairs = [x for r in odd.collect() for x in (F.lit(r.k), F.lit(r.v))]
        told = lambda k: F.coalesce(F.try_element_at(F.create_map(*pairs), k), F.lit(0))
    else:
        told = lambda k: F.lit(0)
    new = lambda e: let(kind_of(e), lambda k: F.struct(k.alias("kind"), surrogate(e, k, key, told).alias("as")))
    text = F.col("text")
    changed = let(F.transform(mentions(text), new), lambda m: F.struct(m["kind"].alias("kinds"), F.array_join(F.flatten(F.zip_with(F.split(text, ANY, -1), m["as"], lambda a, b: F.array(a, b))), "").alias("text")))
    done = F.when(text.rlike(HOLDS) & text.rlike(ANY), changed).otherwise(F.struct(F.array().cast("array<string>").alias("kinds"), text.alias("text")))
    return rows.select("doc_id", done.alias("d")).select("doc_id", "d.text", F.size("d.kinds").cast("bigint").alias("n_entities"), F.array_join("d.kinds", ",").alias("kinds"))
