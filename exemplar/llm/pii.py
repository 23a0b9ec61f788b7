"""Personal data replaced by keyed surrogates, with built-in functions.

One pattern with an alternative for each type walks over a text once; splitting and extracting at it gives what lies
between the entities and the entities themselves. It is tried only on texts that pass a plain gate which every entity
passes. Names are found by a title or a phrase that announces one; the words of a name so introduced are then looked
for in the whole text, so a later surname, first name or full name without a title goes too.

Entities have a canonical form: lower case, bare digits without a country code, single octets, the words of a name one
by one. Each form gets one surrogate of its type: digits for digits, letters for letters of the same case, octets for
octets, a made-up word of the same script and gender for a word of a name, check digits where the entity had valid
ones. As names go word by word, "Mr. John Smith", "John Smith" and "Smith" stay one person. The surrogate follows from a
keyed hash (HMAC of SHA-256), so an entity has the same one everywhere, whatever its spelling. Two entities that come to
the same surrogate, or a surrogate that is an entity of the corpus, are drawn again until all are distinct.
"""

from __future__ import annotations

import hashlib
import secrets

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from exemplar.llm.common import documents, set_aside
from exemplar.storage import importable, materialize, n_shuffle, release

#: Where a session names the key; without it each call draws one that nobody can recompute.
KEY_SETTING = "spark.exemplar.surrogate.key"
FEMALE = ("Mrs.", "Mrs", "Ms.", "Ms", "Miss", "Frau", "Señora", "Madame", "Mme", "Госпожа", "госпожа", "Κυρία", "κυρία")
MALE = ("Mr.", "Mr", "Herr", "Señor", "Monsieur", "Господин", "господин", "Κύριος", "κύριος")
EITHER = ("Dr.", "Dr", "Prof.", "Prof")
#: What announces a name of two words or more.
CUES = ("signed by", "Signed by", "name is", "Name:", "name:", "Dear", "Sincerely,", "Regards,", "regards,")


def _any_of(words: tuple[str, ...]) -> str:
    return "(?:" + "|".join(w.replace(".", "\\.") for w in words) + ")"


TITLE = _any_of(FEMALE + MALE + EITHER)
WORD = "\\p{Lu}(?:\\p{L}|['’-](?=\\p{Lu}))++"
LINK = "(?: \\p{Lu}\\.)?(?: (?:van|von|de|del|der|la|di))*+"
#: Possessive and begun at the start of a run, so a long run without an entity is walked over once.
PATTERNS = {
    "email": "(?<![\\w.%+-])[\\w.%+-]++@[A-Za-z0-9-]++(?:\\.[A-Za-z0-9-]++)+",
    "iban": "(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,4})?(?![A-Za-z0-9])",
    "card": "(?<![0-9])(?:[0-9]{4}[ -]?){3}[0-9]{4}(?![0-9])",
    "ip": "(?<![0-9.])[0-9]{1,3}(?:\\.[0-9]{1,3}){3}(?!\\.?[0-9])",
    "ssn": "(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "phone": "(?<![0-9(+])(?:\\+[0-9]{1,3}[ .-]?)?(?:\\([0-9]{3}\\)[ .-]?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9])",
    "name": f"(?<!\\p{{L}})(?:{TITLE} )++{WORD}(?:{LINK} {WORD})?",
    "announced": f"(?<={_any_of(CUES)} ){WORD}(?:{LINK} {WORD})",
}
ANY = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: Holds for every text with a number, an account or a title; ``passes`` looks for the rest.
GATE = f"[0-9][0-9 .()-]{{5,}}[0-9]|[A-Z]{{2}}[0-9]{{2}}|(?=[MFSDHPГгΚκ]){TITLE} "
#: Syllables of made-up names by script, and the endings of a woman's, a man's and anybody's.
SYLLABLES = {
    "latin": (["ba", "be", "da", "do", "fe", "ga", "ka", "la", "le", "li", "ma", "mi", "na", "no", "ra", "re", "ro", "sa", "ta", "vi"], "ra", "ron", "ley"),
    "cyrillic": (["ба", "ве", "да", "жо", "ка", "ла", "ми", "на", "ро", "се", "та", "ви"], "на", "рин", "ко"),
    "greek": (["βα", "γε", "δα", "κο", "λα", "μι", "να", "ρο", "σε", "τα", "φι", "χα"], "να", "ρος", "ου"),
}


def surrogate_key(spark: SparkSession) -> str:
    """The session's key, or a random one for this call."""
    return spark.conf.get(KEY_SETTING, None) or secrets.token_hex(32)


def keyed_hash(key: str, message: Column) -> Column:
    """HMAC-SHA-256 of a text, in hexadecimal digits."""
    raw = key.encode()
    raw = (hashlib.sha256(raw).digest() if len(raw) > 64 else raw).ljust(64, b"\0")
    inner = F.sha2(F.concat(F.lit(bytes(b ^ 0x36 for b in raw)), message.cast("binary")), 256)
    return F.sha2(F.concat(F.lit(bytes(b ^ 0x5C for b in raw)), F.unhex(inner)), 256)


def kind_of(found: Column) -> Column:
    return (
        F.when(found.contains("@"), "email")
        .when(~found.rlike("[0-9]"), "name")
        .when(found.rlike("^[A-Z]"), "iban")
        .when(found.rlike("^[0-9]{1,3}(?:\\.[0-9]{1,3}){3}$"), "ip")
        .when(found.rlike("^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), "ssn")
        .when(found.rlike("^(?:[0-9]{4}[ -]?){3}[0-9]{4}$"), "card")
        .otherwise("phone")
    )


def bare_name(found: Column) -> Column:
    return F.regexp_replace(found, f"^(?:{TITLE} )+", "")


def name_words(found: Column) -> Column:
    """The words of a name that stand for a person: neither titles, initials nor particles."""
    return F.filter(F.split(bare_name(found), " "), lambda w: w.rlike("^\\p{Lu}") & ~w.endswith("."))


def canonical(kind: Column, found: Column) -> Column:
    """The form that all spellings of an entity other than a name share."""
    octets = F.array_join(F.transform(F.split(found, "\\."), lambda x: x.cast("int").cast("string")), ".")
    digits = F.regexp_replace(found, "[^0-9]", "")
    return (
        F.when(kind == "email", F.lower(found))
        .when(kind == "ip", octets)
        .when(kind == "iban", F.regexp_replace(found, " ", ""))
        .when(kind == "phone", F.right(digits, F.lit(10)))
        .otherwise(digits)
    )


def units(found: Column) -> Column:
    """``array<struct<type,canon,gender>>``: what of an entity is replaced as one; words of a name one by one.

    A title tells the gender of a first name, or of a name that stands alone.
    """
    kind = kind_of(found)
    title = F.when(found.rlike(f"^{_any_of(FEMALE)} "), "f").when(found.rlike(f"^{_any_of(MALE)} "), "m")
    words = F.transform(name_words(found), lambda w, i: F.struct(F.lit("name").alias("type"), w.alias("canon"), F.when(i == 0, title).alias("gender")))
    other = F.array(F.struct(kind.alias("type"), canonical(kind, found).alias("canon"), F.lit(None).cast("string").alias("gender")))
    return F.when(kind == "name", words).otherwise(other)


def passes(text: Column) -> Column:
    """Whether a text may hold an entity: true for every one that does, by cheap looks."""
    out = text.contains("@")
    for cue in CUES:
        out = out | text.contains(f"{cue} ")
    return out | text.rlike(GATE)


def _draw(seed: Column, i: Column, n: int) -> Column:
    return F.pmod(F.xxhash64(seed, i), F.lit(n)).cast("int")


def _letters(text: Column) -> Column:
    return F.filter(F.split(text, ""), lambda c: c != "")


def _luhn_total(digits: Column) -> Column:
    """Sum of the Luhn digits of a number whose last digit is the check digit."""
    worth = F.transform(F.reverse(_letters(digits)), lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise(c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0)))
    return F.aggregate(worth, F.lit(0), lambda a, x: a + x)


def _mod97(text: Column) -> Column:
    """Remainder by 97 of an account whose letters count as 10 to 35."""
    return F.aggregate(_letters(text), F.lit(0), lambda r, c: F.when(c.rlike("[0-9]"), (r * 10 + c.try_cast("int")) % 97).otherwise((r * 100 + F.ascii(c) - 55) % 97))


def surrogate(kind: Column, canon: Column, gender: Column, attempt: Column, key: str) -> Column:
    """The ``attempt``-th surrogate of an entity, in canonical form."""
    seed = keyed_hash(key, F.concat_ws("\x1f", kind, canon, attempt.cast("string")))
    changed = F.array_join(
        F.transform(
            _letters(canon),
            lambda c, i: F.when(c.rlike("[0-9]"), _draw(seed, i, 10).cast("string"))
            .when(c.rlike("[a-z]"), F.char(F.lit(97) + _draw(seed, i, 26)))
            .when(c.rlike("[A-Z]"), F.char(F.lit(65) + _draw(seed, i, 26)))
            .otherwise(c),
        ),
        "",
    )
    # The last label of a host and the country of an account stay.
    email = F.concat(F.regexp_replace(changed, "\\.[^.]*$", ""), F.regexp_extract(canon, "(\\.[^.]*)$", 1))
    country, rest = F.substring(canon, 1, 2), F.substring(changed, 5, 64)
    good = _mod97(F.concat(F.substring(canon, 5, 64), F.substring(canon, 1, 4))) == 1
    digits = F.lpad((F.lit(98) - _mod97(F.concat(rest, country, F.lit("00")))).cast("string"), 2, "0")
    iban = F.when(good, F.concat(country, digits, rest)).otherwise(F.concat(country, F.substring(changed, 3, 64)))
    octets = F.array_join(F.transform(F.split(canon, "\\."), lambda c, i: (_draw(seed, i, 254) + 1).cast("string")), ".")
    # A valid card number stays valid: its last digit is chosen so that the sum is a multiple of ten.
    open_ = F.concat(F.substring(changed, 1, 15), F.lit("0"))
    checked = F.concat(F.substring(changed, 1, 15), F.pmod(F.lit(10) - _luhn_total(open_), F.lit(10)).cast("string"))
    card = F.when(_luhn_total(canon) % 10 == 0, checked).otherwise(changed)

    def made_up(script: str) -> Column:
        parts, female, male, either = SYLLABLES[script]
        table = F.array(*[F.lit(p) for p in parts])
        ending = F.when(gender == "f", female).when(gender == "m", male).otherwise(either)
        # One more syllable with each attempt, so names never run out.
        body = F.transform(F.sequence(F.lit(0), attempt + 1), lambda j: F.get(table, _draw(seed, j, len(parts))))
        return F.initcap(F.concat(F.array_join(body, ""), ending))

    name = F.when(canon.rlike("[\\p{IsCyrillic}]"), made_up("cyrillic")).when(canon.rlike("[\\p{IsGreek}]"), made_up("greek")).otherwise(made_up("latin"))
    name = F.when((canon == F.upper(canon)) & (F.length(canon) > 1), F.upper(name)).otherwise(name)
    return F.when(kind == "email", email).when(kind == "ip", octets).when(kind == "card", card).when(kind == "iban", iban).when(kind == "name", name).otherwise(changed)


def written(kind: Column, found: Column, canon: Column) -> Column:
    """A surrogate in the spelling of the entity that it replaces: its marks, its case, its country code."""
    letters = _letters(found)
    bare = F.when(kind == "iban", "[A-Z0-9]").otherwise("[0-9]")
    # The characters of the canonical form take the places of the last ones in the spelling.
    skip = F.length(canon) - F.size(F.filter(letters, lambda c: F.rlike(c, bare))) + 1
    placed = F.aggregate(
        letters,
        F.struct(skip.alias("at"), F.lit("").alias("out")),
        lambda s, c: F.when(F.rlike(c, bare), F.struct((s["at"] + 1).alias("at"), F.concat(s["out"], F.when(s["at"] > 0, F.substring(canon, s["at"], F.lit(1))).otherwise(c)).alias("out"))).otherwise(
            F.struct(s["at"].alias("at"), F.concat(s["out"], c).alias("out"))
        ),
        lambda s: s["out"],
    )
    cased = F.when(found == F.upper(found), F.upper(canon)).otherwise(
        F.array_join(F.transform(_letters(canon), lambda c, i: F.when(F.get(letters, i).rlike("^\\p{Lu}$"), F.upper(c)).otherwise(c)), "")
    )
    return F.when(kind == "email", cased).when(kind == "ip", canon).otherwise(placed)


def surrogate_table(entities: DataFrame, key: str, rounds: int = 50) -> DataFrame:
    """``(type, canon, n, surrogate)`` for ``entities(type, canon, gender, n)``; surrogates are distinct and no entities.

    Of entities that draw the same surrogate the first one keeps it; the others, and those whose surrogate is an
    entity, draw again with the next attempt. Usually nothing is left after the first round.
    """
    pending, done = entities.withColumn("attempt", F.lit(0)), None
    for _ in range(rounds):
        drawn = materialize(pending.withColumn("surrogate", surrogate(F.col("type"), F.col("canon"), F.col("gender"), F.col("attempt"), key)), "drawn")
        taken = entities.select("type", F.col("canon").alias("surrogate"))
        if done is not None:
            taken = taken.unionByName(done.select("type", "surrogate"))
        first = drawn.groupBy("type", "surrogate").agg(F.min("canon").alias("winner")).join(taken.distinct(), ["type", "surrogate"], "left_anti")
        settled = drawn.join(first, ["type", "surrogate"]).where("canon = winner").select("type", "canon", "n", "surrogate")
        before, done = done, materialize(settled if done is None else done.unionByName(settled), "surrogates")
        left = drawn.join(done.select("type", "canon"), ["type", "canon"], "left_anti").withColumn("attempt", F.col("attempt") + 1).drop("surrogate")
        left = materialize(left, "pending")
        release(drawn, *([before] if before is not None else []))
        if left.isEmpty():
            return done
        pending = left
    raise ValueError(f"entities without a distinct surrogate after {rounds} rounds")


def _looked_up(mentions: DataFrame, table: DataFrame) -> DataFrame:
    """``mentions(_id, type, canon)`` with their surrogates.

    An entity of more than an even share of a partition's mentions would send them to one task: such entities, whose
    number is at most that of the shares, are broadcast; all others meet by a shuffle.
    """
    shares = 8 * n_shuffle(mentions.sparkSession)
    total = table.agg(F.sum("n")).first()[0] or 0
    heavy = F.col("n") * F.lit(shares) > F.lit(total)
    hot = F.broadcast(table.where(heavy).select("type", "canon", "surrogate"))
    cold = mentions.join(hot.select("type", "canon"), ["type", "canon"], "left_anti").join(table.where(~heavy).select("type", "canon", "surrogate"), ["type", "canon"])
    return mentions.join(hot, ["type", "canon"]).unionByName(cold)


def pseudonymise(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """``docs`` with their texts rewritten, and ``entities array<struct<type,found,surrogate>>`` in order of place.

    Null texts stay null and empty ones empty, without entities. Repeated rows, and an id that several rows share, are
    rewritten row by row. Columns other than the text are handed through; one named ``entities`` is replaced. An empty
    table gives an empty result. A word of an introduced name is replaced wherever it stands alone in that text in the
    same case, also where it means something else.
    """
    importable(docs.sparkSession)
    packed = docs.select(F.struct(*docs.columns).alias("_row"), F.col(text).cast("string").alias("_text"))
    t = F.coalesce(F.col("_text"), F.lit(""))
    has = passes(t) & t.rlike(ANY)
    none = F.array().cast("array<struct<type:string,found:string,surrogate:string>>")
    plain = packed.where(~has).select("_row", "_text", none.alias("entities"))
    hits = packed.where(has).withColumn("_id", F.monotonically_increasing_id()).withColumn("_found", F.regexp_extract_all("_text", F.lit(ANY), F.lit(0)))
    names = F.flatten(F.transform(F.filter("_found", lambda x: kind_of(x) == "name"), name_words))
    # Longer words first, so that none hides behind its beginning.
    names = F.transform(F.sort_array(F.transform(F.array_distinct(names), lambda w: F.struct((-F.length(w)).alias("n"), w.alias("w")))), lambda s: s["w"])
    hits = hits.withColumn("_names", F.when(F.size(names) > 0, F.array_join(names, "|")))
    also = F.concat(F.lit(ANY + "|(?<!\\p{L})(?:"), "_names", F.lit(")(?: (?:"), "_names", F.lit("))*+(?!\\p{L})"))
    hits = hits.withColumn("_found", F.when(F.col("_names").isNull(), F.col("_found")).otherwise(F.regexp_extract_all("_text", also, F.lit(0))))
    hits = materialize(hits, "hits")
    each = hits.select("_id", F.explode(F.array_distinct(F.flatten(F.transform("_found", units)))).alias("e")).select("_id", "e.*")
    # One row for each text and entity; a text says at most one gender of a word.
    each = materialize(each.groupBy("_id", "type", "canon").agg(F.min("gender").alias("lo"), F.max("gender").alias("hi")), "mentions")
    gender = F.when(F.min("lo") == F.max("hi"), F.min("lo"))
    entities = materialize(each.groupBy("type", "canon").agg(gender.alias("gender"), F.count("*").alias("n")), "entities")
    table = surrogate_table(entities, key)
    named = _looked_up(each.select("_id", "type", "canon"), table)
    entry = F.struct(F.concat_ws("\x1f", "type", "canon").alias("key"), F.col("surrogate").alias("value"))
    lists = named.groupBy("_id").agg(F.map_from_entries(F.collect_list(entry)).alias("_new"))
    both = hits.join(lists, "_id")

    def renamed(found: Column) -> Column:
        kind = kind_of(found)
        words = F.transform(F.split(bare_name(found), " "), lambda w: F.coalesce(F.try_element_at("_new", F.concat(F.lit("name\x1f"), w)), w))
        person = F.concat(F.regexp_extract(found, f"^((?:{TITLE} )*)", 1), F.array_join(words, " "))
        return F.when(kind == "name", person).otherwise(written(kind, found, F.try_element_at("_new", F.concat_ws("\x1f", kind, canonical(kind, found)))))

    both = both.withColumn("_e", F.transform("_found", lambda x: F.struct(kind_of(x).alias("type"), x.alias("found"), renamed(x).alias("surrogate"))))
    between = F.when(F.col("_names").isNull(), F.split("_text", ANY, -1)).otherwise(F.split("_text", also, -1))
    parts = F.zip_with(between, F.col("_e"), lambda a, b: F.concat(a, F.coalesce(b["surrogate"], F.lit(""))))
    changed = both.select("_row", F.array_join(parts, "").alias("_text"), F.col("_e").alias("entities"))
    out = plain.unionByName(changed)
    rest = [F.col("_text").alias(text) if c == text else F.col("_row")[c].alias(c) for c in docs.columns if c.lower() != "entities"]
    return out.select(*rest, "entities")


def op10_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """``(doc_id, text, n_entities, types)``: rewritten texts with the number of entities and their types in order."""
    out = pseudonymise(documents(spark, sf_dir).select("doc_id", "text"), surrogate_key(spark))
    return out.select("doc_id", "text", F.size("entities").cast("long").alias("n_entities"), F.array_join(F.col("entities.type"), ",").alias("types"))


def replace_entities(spark: SparkSession, docs: DataFrame, sf_dir: str) -> DataFrame:
    """Pipeline stage: texts with surrogates; the number of characters follows."""
    docs, back = set_aside(docs, ("text", "n_chars"))
    out = pseudonymise(docs, surrogate_key(spark))
    return (out.withColumn("n_chars", F.length("text").cast("long")) if "n_chars" in docs.columns else out).select(*back)
