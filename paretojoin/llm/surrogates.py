"""Surrogates for personal data, in DataFrame functions alone.

Entities (mail addresses, bank and card numbers, phones, IPv4, identity numbers, titled names) are replaced
by values made from a keyed hash: same type, script, gender of a given name, check digits that hold where the
original's hold, and the punctuation of each mention. A name that stands after a title somewhere in a text is
replaced wherever else that text has it, alone too. An entity is known by its normal form, so every mention in
the corpus gets the same surrogate (coreference). All surrogates are checked: none may equal another one or a
real entity, names of any kind counting as one kind; losers are made anew with a higher attempt until none is
left (distinctness). Attempts draw from ever larger formats, so none is used up.

Defined results: null and empty texts stay; texts without an entity are untouched; equal rows get equal
texts; rows with a null id are kept; initials before a name stay. All columns of the input are kept, but one named
n_entities, whose place the count takes. The key is a secret of whoever runs this: without one nothing is replaced.
"""

from __future__ import annotations

import secrets

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from . import common

#: Titles by the gender that they tell.
FEMALE = "Mrs Ms Miss Frau Señora Sra Dra Madame Mme Mademoiselle Mlle Г-жа".split()
MALE = "Mr Herr Señor Sr Monsieur Г-н".split()
EITHER = "Dr Prof".split()
TITLE = r"(?<![\p{L}\p{N}])(?:" + "|".join(sorted((*FEMALE, *MALE, *EITHER), key=lambda t: (-len(t), t))) + r")\.?\x20(?:(?:Dr|Prof)\.?\x20|\p{Lu}\.\x20)*"
NAME = r"(?:\p{Lu}\p{L}+(?:['-]\p{L}{2,})*|\p{Lu}'\p{L}{2,})"
#: Fixed values. At one place the first that fits wins.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]+)+",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]{4}){3,7}(?:\x20?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ipv4": r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])(?!\.?[0-9])",
    "card": r"(?<![0-9])(?:[0-9]{4}[\x20-][0-9]{4}[\x20-][0-9]{4}[\x20-][0-9]{1,7}|[0-9]{13,19})(?![0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "phone": r"(?:\+[0-9]{1,3}[\x20.-]?)?(?:\([0-9]{2,4}\)[\x20.-]?|(?<![0-9])[0-9]{2,4}[\x20.-])[0-9]{3,4}[\x20.-]?[0-9]{4}(?![0-9])|\+[0-9]{8,14}(?![0-9])",
    "person": TITLE + NAME + r"(?:\x20" + NAME + ")?",
}
ALL = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: A text without any of these cannot hold an entity.
TITLED = "(?:" + "|".join((*FEMALE, *MALE, *EITHER)) + r")\.?\x20"
HINT = r"@|[0-9]{4}|[0-9]\.[0-9]|" + TITLED

#: What names are made of, by script: syllables, and the ends of given names by gender.
SYLLABLES = {"latin": "ba be bo da de do fa ga ha ka ke la le lo ma me mo na ne no ra re ro sa se so ta te to va".split(), "cyrillic": "ба бо да до ка ке ла ло ма мо на но ра ро са со та то ва во".split()}
ENDS = {
    ("latin", "f"): "na la ra ia sa ina ela ea".split(),
    ("latin", "m"): "n r s k l d us ert".split(),
    ("cyrillic", "f"): "на ла ра ия са ина".split(),
    ("cyrillic", "m"): "н р с к л ан".split(),
}
CYRILLIC = r"[\x{0400}-\x{04FF}]"
#: From attempt LONGER on, numbers and addresses get longer.
LONGER, ATTEMPTS = 6, 30

PART = "array<struct<prefix:string,kind:string,norm:string,raw:string>>"


def stream(key: str, kind: Column, norm: Column, attempt: int) -> Column:
    """Keyed pseudo-random bytes as hex, 128 of them."""
    return F.concat(*[F.sha2(F.concat_ws("\x1f", F.lit(key), kind, norm, F.lit(f"{attempt}.{i}"), F.lit(key)), 256) for i in range(4)])


def byte(bits: Column, i: Column) -> Column:
    return F.conv(F.substr(bits, (i % 128) * 2 + 1, F.lit(2)), 16, 10).cast("int")


def chars(s: Column) -> Column:
    return F.filter(F.split(s, ""), lambda c: c != "")


def shaped(s: Column, bits: Column, fixed: int = 0) -> Column:
    """Digits become digits and ASCII letters letters of their case; the rest and the first `fixed` stay."""

    def one(c: Column, i: Column) -> Column:
        v = byte(bits, i)
        return (
            F.when(i < fixed, c)
            .when(c.rlike("[0-9]"), (v % 10).cast("string"))
            .when(c.rlike("[a-z]"), F.char(97 + v % 26))
            .when(c.rlike("[A-Z]"), F.char(65 + v % 26))
            .otherwise(c)
        )

    return F.array_join(F.transform(chars(s), one), "")


def luhn(s: Column) -> Column:
    """Checksum modulo 10 of a string of digits; 0 for sound card numbers."""
    digit = lambda c, i: F.when(i % 2 == 1, (c.cast("int") * 2) % 10 + F.floor(c.cast("int") / 5)).otherwise(c.cast("int"))
    return F.aggregate(F.transform(chars(F.reverse(s)), digit), F.lit(0).cast("long"), lambda a, x: a + x) % 10


def mod97(s: Column) -> Column:
    """Remainder of digits and letters A-Z (as 10 to 35) read as one number."""
    return F.aggregate(chars(s), F.lit(0), lambda a, c: F.when(c.rlike("[0-9]"), (a * 10 + F.ascii(c) - 48) % 97).otherwise((a * 100 + F.ascii(c) - 55) % 97).cast("int"))


def pick(values: list[str], v: Column) -> Column:
    return F.get(F.lit(values), v % len(values))


def more_digits(bits: Column, attempt: int) -> Column:
    """Digits by which a number grows in late attempts."""
    return F.concat(F.lit(""), *[(byte(bits, F.lit(100 + i)) % 10).cast("string") for i in range(max(0, attempt - LONGER + 1))])


def card(norm: Column, bits: Column, attempt: int) -> Column:
    made = F.concat(shaped(F.substr(norm, F.lit(1), F.length(norm) - 1), bits, 1), more_digits(bits, attempt))
    check = ((10 - luhn(F.concat(made, F.lit("0")))) % 10).cast("string")
    return F.concat(made, F.when(luhn(norm) == 0, check).otherwise((byte(bits, F.lit(99)) % 10).cast("string")))


def iban(norm: Column, bits: Column, attempt: int) -> Column:
    """The country stays; its check digits hold if the original's do."""
    country, body = F.substr(norm, F.lit(1), F.lit(2)), F.concat(shaped(F.substr(norm, F.lit(5)), bits), more_digits(bits, attempt))
    check = F.lpad((98 - mod97(F.concat(body, country, F.lit("00")))).cast("string"), 2, "0")
    sound = mod97(F.concat(F.substr(norm, F.lit(5)), F.substr(norm, F.lit(1), F.lit(4)))) == 1
    return F.concat(country, F.when(sound, check).otherwise(F.concat(*[(byte(bits, F.lit(90 + i)) % 10).cast("string") for i in range(2)])), body)


def address(bits: Column, attempt: int) -> Column:
    """Private, then reserved, then all addresses; at last with a port."""
    first = F.lit("10") if attempt < 2 else (240 + byte(bits, F.lit(3)) % 16).cast("string") if attempt < 4 else byte(bits, F.lit(3)).cast("string")
    port = F.concat(F.lit(":1"), more_digits(bits, attempt)) if attempt >= LONGER else F.lit("")
    return F.concat(F.concat_ws(".", first, *[byte(bits, F.lit(i)).cast("string") for i in range(3)]), port)


def name(norm: Column, bits: Column, kind: Column, attempt: int) -> Column:
    """Syllables, more of them with each attempt; a given name ends as its gender's do."""

    def syllables(script: str, n: int) -> Column:
        return F.concat(*[pick(SYLLABLES[script], byte(bits, F.lit(i))) for i in range(n)])

    def of(script: str) -> Column:
        f, m = (pick(ENDS[script, g], byte(bits, F.lit(40))) for g in "fm")
        end = F.when(kind == "given_f", f).when(kind == "given_m", m).otherwise(F.when(byte(bits, F.lit(41)) % 2 == 0, f).otherwise(m))
        return F.initcap(F.when(kind == "surname", syllables(script, 3 + attempt)).otherwise(F.concat(syllables(script, 2 + attempt), end)))

    return F.when(norm.rlike(CYRILLIC), of("cyrillic")).otherwise(of("latin"))


def surrogate(key: str, kind: Column, norm: Column, attempt: int) -> Column:
    bits = stream(key, kind, norm, attempt)
    local = F.substring_index(norm, "@", 1)
    return (
        F.when(kind == "email", F.concat(shaped(local, bits), F.when(F.lit(attempt > 2), F.substr(bits, F.lit(200), F.lit(attempt))).otherwise(F.lit("")), F.lit("@mail"), (byte(bits, F.lit(120)) % 100).cast("string"), F.lit(".example."), pick(["com", "net", "org"], byte(bits, F.lit(121)))))
        .when(kind == "ipv4", address(bits, attempt))
        .when(kind == "card", card(norm, bits, attempt))
        .when(kind == "iban", iban(norm, bits, attempt))
        .when(kind == "phone", F.concat(shaped(norm, bits, 2), more_digits(bits, attempt)))
        .when(kind == "ssn", F.concat(shaped(norm, bits), more_digits(bits, attempt)))
        .otherwise(name(norm, bits, kind, attempt))
    )


def rendered(kind: Column, raw: Column, made: Column) -> Column:
    """The surrogate in the punctuation, or the case, of this mention; what is longer than the mention follows it."""
    signs = chars(raw)
    kept = F.transform(signs, lambda c: c.rlike("[A-Za-z0-9+]"))
    filled = F.aggregate(
        F.arrays_zip(signs.alias("c"), kept.alias("k")),
        F.struct(F.lit(1).alias("at"), F.lit("").alias("out")),
        lambda acc, x: F.struct((acc["at"] + x["k"].cast("int")).alias("at"), F.concat(acc["out"], F.when(x["k"], F.substr(made, acc["at"], F.lit(1))).otherwise(x["c"])).alias("out")),
        lambda acc: F.concat(acc["out"], F.substr(made, acc["at"])),
    )
    return F.when(kind.isin("card", "iban", "phone", "ssn"), filled).when(kind.isin("email", "ipv4"), made).when((raw == F.upper(raw)) & (F.length(raw) > 1), F.upper(made)).otherwise(made)


def _part(prefix: Column, kind: str | Column, norm: Column, raw: Column) -> Column:
    return F.struct(prefix.alias("prefix"), (F.lit(kind) if isinstance(kind, str) else kind).alias("kind"), norm.alias("norm"), raw.alias("raw"))


def person_parts(hit: Column) -> Column:
    """A part for each word of a titled name; what stands before it is its prefix."""
    title = F.regexp_extract(hit, "^" + TITLE, 0)
    rest = F.substr(hit, F.length(title) + 1)
    first, last = F.substring_index(rest, " ", 1), F.regexp_extract(rest, r"\x20(.+)$", 1)
    starts = lambda titles: hit.rlike("^(?:" + "|".join(titles) + r")\.?\x20")
    given = F.when(starts(FEMALE), "given_f").when(starts(MALE), "given_m").otherwise("given_u")
    alone = F.array(_part(title, "surname", F.lower(rest), rest))
    return F.when(last == "", alone).otherwise(F.array(_part(title, given, F.lower(first), first), _part(F.lit(" "), "surname", F.lower(last), last))).cast(PART)


def names_of(text: Column) -> Column:
    """The words of all titled names of a text, as parts."""
    return F.when(text.rlike(TITLED), F.flatten(F.transform(F.regexp_extract_all(text, F.lit(PATTERNS["person"]), F.lit(0)), person_parts))).otherwise(F.array().cast(PART))


def pattern_of(names: Column) -> Column:
    """The pattern of a text's entities: the fixed kinds, and its own titled names standing alone, as they are, capitalised or in capitals.

    Names hold letters, apostrophes and hyphens only, so they are their own patterns; longer ones come first.
    """
    words = F.array_distinct(F.flatten(F.transform(names, lambda n: F.array(n["raw"], F.initcap(n["raw"]), F.upper(n["raw"])))))
    ordered = F.transform(F.array_sort(F.transform(words, lambda w: F.struct((-F.length(w)).alias("n"), w.alias("w")))), lambda x: x["w"])
    alone = F.concat(F.lit(ALL + r"|(?<![\p{L}\p{N}'-])(?:"), F.array_join(ordered, "|"), F.lit(r")(?![\p{L}\p{N}])"))
    return F.when(F.size(words) > 0, alone).otherwise(F.lit(ALL))


def entity_parts(hit: Column, names: Column) -> Column:
    """What is to be replaced in one match: names give a part for each word."""
    known = F.get(F.filter(names, lambda n: n["norm"] == F.lower(hit)), F.lit(0))
    norms = {"email": F.lower(hit), "ipv4": hit}
    out = person_parts(hit)
    for kind, pattern in reversed(PATTERNS.items()):
        if kind != "person":
            norm = norms.get(kind, F.regexp_replace(hit, r"[^A-Za-z0-9+]", ""))
            out = F.when(hit.rlike(f"^(?:{pattern})$"), F.array(_part(F.lit(""), kind, norm, hit)).cast(PART)).otherwise(out)
    return F.when(known.isNotNull(), F.array(_part(F.lit(""), known["kind"], known["norm"], hit)).cast(PART)).otherwise(out)


def mentions(docs: DataFrame, id_col: str, text_col: str) -> DataFrame:
    """A row for each part of each match: _id and _key (the row), m, k (its place), prefix, kind, norm, raw."""
    df = docs.where(F.col(text_col).rlike(HINT)).select(F.col(id_col).alias("_id"), F.xxhash64(id_col, text_col).alias("_key"), F.col(text_col).alias("_text"), names_of(F.col(text_col)).alias("_names"))
    df = df.select("_id", "_key", "_names", F.regexp_extract_all("_text", pattern_of(F.col("_names")), F.lit(0)).alias("_hits"))
    df = df.where(F.size("_hits") > 0).dropDuplicates(["_id", "_key"])
    df = df.select("_id", "_key", "_names", F.posexplode("_hits").alias("m", "hit"))
    return df.select("_id", "_key", "m", F.posexplode(entity_parts(F.col("hit"), F.col("_names"))).alias("k", "p")).select("_id", "_key", "m", "k", "p.*")


def family(kind: Column) -> Column:
    """Names of any kind are told apart from each other."""
    return F.when(kind.startswith("given") | (kind == "surname"), "name").otherwise(kind)


def assign(entities: DataFrame, key: str, attempts: int = ATTEMPTS) -> DataFrame:
    """(kind, norm) to (kind, norm, made): keyed, and no two alike nor like a real entity."""
    real = common.cut(entities.select("kind", "norm").distinct(), "pii-entities")
    settled, open_ = None, real
    for attempt in range(attempts):
        made = open_.select("kind", "norm", surrogate(key, F.col("kind"), F.col("norm"), attempt).alias("made"), F.lit(1).alias("fresh"))
        every = made if settled is None else settled.withColumn("fresh", F.lit(0)).unionByName(made)
        every = every.withColumns({"fam": family(F.col("kind")), "low": F.lower("made")})
        first = every.groupBy("fam", "low").agg(F.min(F.struct("fresh", "kind", "norm")).alias("best"))
        taken = real.select(family(F.col("kind")).alias("fam"), F.lower("norm").alias("low"), F.lit(1).alias("is_real")).distinct()
        judged = every.join(first, ["fam", "low"]).join(taken, ["fam", "low"], "left")
        mine = (F.col("best.norm") == F.col("norm")) & (F.col("best.kind") == F.col("kind"))
        judged = common.cut(judged.select("kind", "norm", "made", (mine & F.col("is_real").isNull()).alias("good")), "pii-round")
        settled, open_ = judged.where("good").drop("good"), judged.where("not good").select("kind", "norm")
        if open_.isEmpty():
            return settled
    raise RuntimeError(f"{open_.count()} surrogates still clash after {attempts} attempts")


def replace(docs: DataFrame, key: str, id_col: str = "doc_id", text_col: str = "text", max_broadcast: int = 200_000) -> DataFrame:
    """Every row of docs with its text replaced, and n_entities."""
    if not key:
        raise ValueError("surrogates need a secret key")
    docs = common.without(docs, "n_entities")
    found = common.cut(mentions(docs, id_col, text_col), "pii-mentions")
    made = common.lean(assign(found, key), max_broadcast, "pii-made")
    done = found.join(made, ["kind", "norm"]).select("_id", "_key", "m", "k", F.concat("prefix", rendered(F.col("kind"), F.col("raw"), F.col("made"))).alias("piece"))
    # dealt by row once: first each match, then the row's list of matches
    matches = done.repartition("_id", "_key").groupBy("_id", "_key", "m").agg(F.array_join(F.transform(F.array_sort(F.collect_list(F.struct("k", "piece"))), lambda x: x["piece"]), "").alias("piece"))
    row, new = common.unused(docs, "_row", "_new")
    lists = matches.groupBy("_id", "_key").agg(F.transform(F.array_sort(F.collect_list(F.struct("m", "piece"))), lambda x: x["piece"]).alias(new))
    lists = lists.select(F.col("_id").alias(f"{row}_id"), F.col("_key").alias(f"{row}_key"), new)
    hinted = F.coalesce(F.col(text_col).rlike(HINT), F.lit(False))
    marked = docs.where(hinted).withColumn(row, F.xxhash64(id_col, text_col))
    joined = marked.join(lists, F.col(id_col).eqNullSafe(F.col(f"{row}_id")) & (F.col(row) == F.col(f"{row}_key")), "left")
    gaps = F.split(text_col, pattern_of(names_of(F.col(text_col))), -1)
    text = F.array_join(F.flatten(F.zip_with(gaps, new, lambda gap, piece: F.array(gap, F.coalesce(piece, F.lit(""))))), "")
    touched = joined.select(*[F.when(F.col(new).isNotNull(), text).otherwise(F.col(text_col)).alias(c) if c == text_col else F.col(f"`{c}`") for c in docs.columns], F.when(F.col(new).isNotNull(), F.size(new)).otherwise(0).cast("long").alias("n_entities"))
    return docs.where(~hinted).withColumn("n_entities", F.lit(0).cast("long")).unionByName(touched)


def secret(spark: SparkSession) -> str:
    """The key named in the session's setting spark.paretojoin.surrogate.key; without one a key of this call alone, kept nowhere."""
    return spark.conf.get("spark.paretojoin.surrogate.key", None) or secrets.token_hex(32)


def op10_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return replace(common.table(spark, sf_dir, "documents").select("doc_id", "text"), secret(spark))
