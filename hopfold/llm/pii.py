"""Surrogates for personal data: keyed, type-consistent, distinct and coreferent.

One alternation of patterns finds e-mail addresses, phone numbers, payment
cards, IPv4 addresses, social security numbers, bank accounts, secrets and
names beside a form of address. The normal form of an entity and a key give its
surrogate: digits become digits, letters letters of the same case, separators
stay. A card or bank account with a valid check keeps a valid one, and an
account its country; an e-mail address keeps the shape of its local part, and
all addresses of a domain share a domain below the reserved names (example.com,
.example and so on); a private IPv4 address becomes one of 10.0.0.0/8, any other
one of the reserved block from 240.0.0.0 on.

The words of a name are entities of their own, the same wherever they stand, so
"Mrs Anna Smith", "Dr Anna Smith" and "Mrs Smith" stay one family. A word's
surrogate is built of syllables (characters in Han script) of the word's script,
with an ending for the gender that the forms of address beside it as a given
name show over all documents; where they show none or both, the ending is
neutral. Hyphens and capitals are kept.

Two checks keep distinct entities distinct: surrogates that several entities
share, or that are themselves entities of the corpus, are drawn again with
another salt, until none is left or a digest is added. Surrogates are checked as
they are written into the text, but for separators and capitals.

Only built-in column functions run. Texts never take part in the entity joins;
they are cut at the entities and joined again in one pass. Entities that make up
a large share of all mentions are joined by broadcast (their number is bounded).

Defined results: null texts stay null; texts without entities stay as they are;
repeated rows get the same surrogates; an empty key is a key; a name without a
form of address is not found; other columns are kept by ``pseudonymise``.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from hopfold.llm.common import join_counted, stage

# Forms of address by the gender they show; Han forms follow the name.
FEMALE = ("Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Se\u00f1ora", "Sra", "Signora", "госпожа", "Госпожа", "г-жа", "Г-жа", "κυρία", "Κυρία")
MALE = ("Mr", "Herr", "Monsieur", "Se\u00f1or", "Signor", "господин", "Господин", "г-н", "Г-н", "κύριος", "Κύριος", "κύριε", "Κύριε")
EITHER = ("Dr", "Prof")
HAN_FEMALE = ("女士", "小姐", "太太")
HAN_MALE = ("先生",)
_HAN_FORMS = "|".join(HAN_FEMALE + HAN_MALE)
_FORMS = "|".join(sorted(FEMALE + MALE + EITHER, key=len, reverse=True))
_NAME_WORD = r"\p{Lu}[\p{L}\p{M}'\u2019\-]{1,60}"

# Patterns by kind, tried in this order (Java regular expressions).
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+\-\u00C0-\u024F])[A-Za-z0-9\u00C0-\u024F][A-Za-z0-9._%+\-\u00C0-\u024F]{0,63}@[A-Za-z0-9\-]{1,63}(?:\.[A-Za-z0-9\-]{1,63}){0,8}\.[A-Za-z]{2,24}",
    "secret": r"(?i:\b(?:api[_-]?key|access[_-]?key|secret|token|password|passwd|pwd)\b)[\"']?\s*[:=]\s*[\"']?[A-Za-z0-9_\-/+=.]{8,}|\bAKIA[0-9A-Z]{16}\b|\bgh[pousr]_[A-Za-z0-9]{20,}\b|\bsk-[A-Za-z0-9]{20,}\b",
    "iban": r"\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?\b",
    "card": r"\b[0-9](?:[ \-]?[0-9]){12,18}\b",
    "ssn": r"\b[0-9]{3}-[0-9]{2}-[0-9]{4}\b",
    "ipv4": r"\b(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]{1,2})\b",
    "phone": r"\+[0-9]{1,3}[ .\-]?\(?[0-9]{2,4}\)?(?:[ .\-]?[0-9]{2,4}){2,4}\b|\(?\b[0-9]{3}\)?[ .\-][0-9]{3}[.\-][0-9]{4}\b",
    "name": rf"(?<![\p{{L}}\p{{N}}_])(?:{_FORMS})\.? {_NAME_WORD}(?: {_NAME_WORD})?|(?<!\p{{IsHan}})\p{{IsHan}}{{1,4}}?(?:{_HAN_FORMS})",
}
ANY = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: How often a colliding surrogate is drawn anew before a digest is added.
DRAWS = 4

# What names are built of by script, and their endings for female, male and unknown.
_SYLLABLES = {
    "Cyrillic": tuple("ба ден фи гор хал юн ке лом ми нар пел ко рис сул тев вин".split()),
    "Greek": tuple("βα δεν φι γορ χαλ ζυν κε λομ μι ναρ πελ κο ρισ σουλ τεβ γιν".split()),
    "Han": tuple("白方高郭何胡江金雷林陆罗孟潘秦宋"),
    "Latin": tuple("ba den fi gor hal jun ke lom mi nar pel quo ris sul tev wyn".split()),
}
_ENDINGS = {"Cyrillic": ("а", "ор", "ен"), "Greek": ("α", "ος", "ι"), "Han": ("娟", "强", "宁"), "Latin": ("a", "or", "en")}


def kind_of(entity: Column) -> Column:
    """Kind of a found entity: the first pattern that matches all of it."""
    out = None
    for kind, p in PATTERNS.items():
        hit = entity.rlike(f"^(?:{p})$")
        out = F.when(hit, F.lit(kind)) if out is None else out.when(hit, F.lit(kind))
    return out.otherwise(F.lit("name"))


def normal_form(entity: Column, kind: Column) -> Column:
    """What makes two mentions the same entity: digits of numbers, lower case of addresses and of the words of a name."""
    digits = F.regexp_replace(entity, r"[^0-9A-Za-z]", "")
    secret = F.regexp_replace(entity, r"^(?i:[a-z_\-]+)[\"']?\s*[:=]\s*[\"']?", "")
    return F.when(kind.isin("email", "name"), F.lower(entity)).when(kind == "ipv4", entity).when(kind == "secret", secret).otherwise(digits)


def draw_bytes(key: str, kind: Column, norm: Column, salt: Column) -> Column:
    """32 numbers below 256 from the key, the entity and the salt."""
    bits = F.sha2(F.concat_ws("\x1f", F.lit(key), kind, norm, salt.cast("string"), F.lit(key)), 256)
    return F.transform(F.array(bits), lambda h: F.transform(F.sequence(F.lit(0), F.lit(31)), lambda i: F.conv(h.substr(i * 2 + 1, F.lit(2)), 16, 10).cast("int")))[0]


def _byte(drawn: Column, i: Column) -> Column:
    """Number i of the draw; beyond the 32nd they come again in another order, shifted."""
    return F.pmod(F.get(drawn, F.pmod(i * 7 + F.floor(i / 32).cast("int"), F.lit(32)).cast("int")) + F.floor(i / 32) * 37, F.lit(256)).cast("int")


def _letters(drawn: Column, i: Column, alphabet: str) -> Column:
    return F.lit(alphabet).substr((F.pmod(_byte(drawn, i), F.lit(len(alphabet))) + 1).cast("int"), F.lit(1))


def same_shape(value: Column, bits: Column) -> Column:
    """Every digit, small and capital letter of ``value`` replaced by another of its kind; the rest stays."""
    chars = F.filter(F.split(value, ""), lambda c: c != "")

    def other(c: Column, i: Column) -> Column:
        return (
            F.when(c.rlike("[0-9]"), F.pmod(_byte(bits, i), F.lit(10)).cast("string"))
            .when(c.rlike("[a-f]"), _letters(bits, i, "abcdef"))
            .when(c.rlike("[a-z\u00df-\u00ff]"), _letters(bits, i, "abcdefghijklmnopqrstuvwxyz"))
            .when(c.rlike("[A-Z\u00c0-\u00de]"), _letters(bits, i, "ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
            .otherwise(c)
        )

    return F.array_join(F.transform(chars, other), "")


def luhn_sum(digits: Column) -> Column:
    """Sum of the check-digit rule over a string of digits, the last one counted singly."""
    d = F.transform(F.filter(F.split(F.reverse(digits), ""), lambda c: c != ""), lambda c: c.cast("int"))
    doubled = F.transform(d, lambda x, i: F.when(i % 2 == 1, F.when(x > 4, x * 2 - 9).otherwise(x * 2)).otherwise(x))
    return F.aggregate(doubled, F.lit(0), lambda acc, x: acc + x)


def _syllables(digits: Column, script: str) -> Column:
    """A word spelled by an array of numbers, one syllable each."""
    table = F.array(*map(F.lit, _SYLLABLES[script]))
    return F.array_join(F.transform(digits, lambda x: F.get(table, F.pmod(x, F.lit(16)).cast("int"))), "")


def _by_script(norm: Column, make) -> Column:
    out = None
    for script in ("Cyrillic", "Greek", "Han"):
        hit, value = norm.rlike(rf"\p{{Is{script}}}"), make(script)
        out = F.when(hit, value) if out is None else out.when(hit, value)
    return out.otherwise(make("Latin"))


def _name(bits: Column, norm: Column, salt: int, female: Column, male: Column) -> Column:
    """A word of the script of ``norm``, longer with every draw, with the ending for the gender; one of two parts for a name with a hyphen."""

    def make(script: str) -> Column:
        f, m, n = (F.lit(x) for x in _ENDINGS[script])
        ending = F.when(female & ~male, f).when(male & ~female, m).otherwise(n)
        size = (1 if script == "Han" else 2) + salt
        first, second = (F.initcap(_syllables(F.slice(bits, k, size), script)) for k in (1, 17))
        return F.concat(first, F.when(F.instr(norm, "-") > 0, F.concat(F.lit("-"), second)).otherwise(F.lit("")), ending)

    return _by_script(norm, make)


def mod97(text: Column) -> Column:
    """Remainder by 97 of a string of digits and capital letters (A is 10 ... Z is 35)."""
    chars = F.filter(F.split(text, ""), lambda c: c != "")
    value = lambda c: F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)
    return F.aggregate(chars, F.lit(0), lambda acc, c: F.pmod(acc * F.when(c.rlike("[0-9]"), 10).otherwise(100) + value(c), F.lit(97)).cast("int"))


def _account(norm: Column, body: Column) -> Column:
    """A bank account of the same country; with valid check digits if the given one has them."""
    country, rest = F.substring(norm, 1, 2), body.substr(F.lit(5), F.length(body))
    check = F.lpad((98 - mod97(F.concat(rest, country, F.lit("00")))).cast("string"), 2, "0")
    valid = mod97(F.concat(norm.substr(F.lit(5), F.length(norm)), F.substring(norm, 1, 4))) == 1
    return F.concat(country, F.when(valid, check).otherwise(body.substr(F.lit(3), F.lit(2))), rest)


def _address(key: str, norm: Column, bits: Column) -> Column:
    """An e-mail address with a local part of the same shape, at the domain that stands for its domain."""
    domain = F.substring_index(norm, "@", -1)
    word = _syllables(F.slice(draw_bytes(key, F.lit("domain"), domain, F.lit(0)), 1, 4), "Latin")
    top = F.substring_index(domain, ".", -1)
    return F.concat(same_shape(F.substring_index(norm, "@", 1), bits), F.lit("@"), word, F.lit(".example"), F.when(top.isin("com", "net", "org"), F.concat(F.lit("."), top)).otherwise(F.lit("")))


def surrogate_from(key: str, bits: Column, kind: Column, norm: Column, salt: int, female: Column, male: Column) -> Column:
    """Normal form of the surrogate of an entity, from its draw."""
    body = same_shape(norm, bits)
    stem = body.substr(F.lit(1), F.length(body) - 1)
    check = F.pmod(10 - F.pmod(luhn_sum(F.concat(stem, F.lit("0"))), F.lit(10)), F.lit(10))
    card = F.when(F.pmod(luhn_sum(norm), F.lit(10)) == 0, F.concat(stem, check.cast("string"))).otherwise(body)
    private = norm.rlike(r"^(?:10|127|192\.168|172\.(?:1[6-9]|2[0-9]|3[01]))\.")
    head = F.when(private, F.lit("10")).otherwise((240 + F.pmod(F.get(bits, F.lit(3)), F.lit(15))).cast("string"))
    ipv4 = F.concat_ws(".", head, *[F.get(bits, F.lit(k)).cast("string") for k in (0, 1, 2)])
    return (
        F.when(kind == "email", _address(key, norm, bits))
        .when(kind == "ipv4", ipv4)
        .when(kind == "name", _name(bits, norm, salt, female, male))
        .when(kind == "card", card)
        .when(kind == "iban", _account(norm, body))
        .otherwise(body)
    )


def entities(docs: DataFrame) -> DataFrame:
    """(d, t, found): entities of each text in the order of the text; only texts that have some."""
    rows = docs.where("text is not null").select(F.col("doc_id").cast("long").alias("d"), F.xxhash64("text").alias("t"), F.regexp_extract_all("text", F.lit(f"({ANY})"), 0).alias("found"))
    return rows.where(F.size("found") > 0)


def mentions(docs: DataFrame) -> DataFrame:
    """(d, t, i, j, kind, norm, before, core, after, female, male): part j of entity i of a text; only names have several parts."""
    found = entities(docs).select("d", "t", F.posexplode("found").alias("i", "entity")).dropDuplicates(["d", "t", "i"])
    found = found.withColumn("kind", kind_of(F.col("entity")))
    entity, name = F.col("entity"), F.col("kind") == "name"
    form = F.when(name, F.regexp_extract(entity, rf"(?:{_HAN_FORMS})$", 0)).otherwise(F.lit(""))
    han, spaced = F.length("after") > 0, name & (F.length("after") == 0)
    found = found.withColumn("after", form)
    found = found.withColumn("before", F.when(spaced, F.regexp_extract(entity, r"^\S+ ", 0)).otherwise(F.lit("")))
    cores = F.when(spaced, F.split(F.regexp_replace(entity, r"^\S+ ", ""), " ")).when(han, F.array(entity.substr(F.lit(1), F.length(entity) - F.length("after")))).otherwise(F.array(entity))
    found = found.withColumn("cores", cores)
    parts = found.select("d", "t", "i", "kind", "before", "after", F.size("cores").alias("n"), F.posexplode("cores").alias("j", "core"))
    given = han | (spaced & (F.col("n") == 2) & (F.col("j") == 0))
    title = F.regexp_replace("before", r"\.? $", "")
    return parts.select(
        "d", "t", "i", "j", "kind", normal_form(F.col("core"), F.col("kind")).alias("norm"), F.when(F.col("j") == 0, F.col("before")).otherwise(F.lit("")).alias("before"), "core", "after",
        (given & (title.isin(*FEMALE) | F.col("after").isin(*HAN_FEMALE))).alias("female"), (given & (title.isin(*MALE) | F.col("after").isin(*HAN_MALE))).alias("male"),
    )


def _distinct(key: str, kind: Column, norm: Column, sur: Column) -> Column:
    """A surrogate with the entity's digest in it, in letters for names and before the domain of an address."""
    digest = F.sha2(F.concat_ws("\x1f", F.lit(key), norm, F.lit(key)), 256)
    digits = F.transform(F.sequence(F.lit(1), F.lit(32)), lambda i: F.conv(digest.substr(i, F.lit(1)), 16, 10).cast("int"))
    return (
        F.when(kind == "name", _by_script(norm, lambda script: F.concat(F.initcap(_syllables(digits, script)), sur)))
        .when(kind == "email", F.concat(F.substring_index(sur, "@", 1), F.lit("."), F.substring(digest, 1, 32), F.lit("@"), F.substring_index(sur, "@", -1)))
        .otherwise(F.concat_ws("-", sur, F.substring(digest, 1, 40)))
    )


def surrogate_table(found: DataFrame, key: str) -> DataFrame:
    """(kind, norm, sur, n): one distinct surrogate for each distinct entity, with its number of mentions."""
    seen = stage(found.groupBy("kind", "norm").agg(F.count("*").alias("n"), F.max("female").alias("female"), F.max("male").alias("male")), "entities")
    own = seen.select("kind", F.lower("norm").alias("low"))
    open_rows = seen
    done: list[DataFrame] = []
    for salt in range(DRAWS):
        if salt and open_rows.isEmpty():
            break
        bits = open_rows.withColumn("bits", draw_bytes(key, F.col("kind"), F.col("norm"), F.lit(salt)))
        sur = surrogate_from(key, F.col("bits"), F.col("kind"), F.col("norm"), salt, F.col("female"), F.col("male"))
        drawn = stage(bits.select("kind", "norm", "n", "female", "male", sur.alias("sur")).withColumn("low", F.when(F.col("kind") == "secret", F.col("sur")).otherwise(F.lower("sur"))), "drawn")
        taken = reduce(DataFrame.unionByName, [d.select("kind", "low") for d in done], own).distinct()
        # the smallest entity of those that share a surrogate has it, unless it is taken already
        owner = drawn.groupBy("kind", "low").agg(F.min("norm").alias("norm")).join(taken, ["kind", "low"], "left_anti")
        owner = stage(owner.join(drawn.select("kind", "norm", "n", "sur"), ["kind", "norm"]), "owner")
        done.append(owner)
        open_rows = drawn.join(owner.select("kind", "norm"), ["kind", "norm"], "left_anti")
    # what is still shared after all draws gets its own digest added
    rest = open_rows.select("kind", "norm", "n", _distinct(key, F.col("kind"), F.col("norm"), F.col("sur")).alias("sur"))
    return reduce(DataFrame.unionByName, [d.select("kind", "norm", "n", "sur") for d in [*done, rest]])


def _dress(core: Column, kind: Column, sur: Column) -> Column:
    """The surrogate written as the mention was: its separators, and capitals of names."""
    chars = F.filter(F.split(core, ""), lambda c: c != "")
    shaped = F.aggregate(
        chars,
        F.struct(F.lit("").alias("out"), F.lit(0).alias("at")),
        lambda acc, c: F.when(c.rlike("[0-9A-Za-z]"), F.struct(F.concat(acc["out"], sur.substr(acc["at"] + 1, F.lit(1))).alias("out"), (acc["at"] + 1).alias("at"))).otherwise(
            F.struct(F.concat(acc["out"], c).alias("out"), acc["at"].alias("at"))
        ),
        lambda acc: F.concat(acc["out"], F.when(F.length(sur) > acc["at"], sur.substr(acc["at"] + 1, F.lit(100))).otherwise(F.lit(""))),
    )
    capitals = (core == F.upper(core)) & (core != F.lower(core)) & (F.length(core) > 1)
    return (
        F.when(kind == "name", F.when(capitals, F.upper(sur)).otherwise(sur))
        .when(kind == "secret", F.concat(F.regexp_extract(core, r"^((?i:[a-z_\-]+)[\"']?\s*[:=]\s*[\"']?)?", 0), sur))
        .when(kind.isin("email", "ipv4"), sur)
        .otherwise(shaped)
    )


def replaced(docs: DataFrame, key: str) -> DataFrame:
    """(d, t, subs, n): surrogates in the order of the text, and their number."""
    found = stage(mentions(docs), "mentions")
    table = stage(surrogate_table(found, key), "surrogates")
    named = join_counted(found.drop("female", "male"), table, ["kind", "norm"], "n")
    text = F.concat(F.when(F.col("j") == 0, F.lit("\x00")).otherwise(F.lit(" ")), "before", _dress(F.col("core"), F.col("kind"), F.col("sur")), "after")
    dressed = named.select("d", "t", F.struct("i", "j", text.alias("s")).alias("x"))
    # parts in order, cut again where an entity begins
    whole = F.array_join(F.transform(F.sort_array(F.collect_list("x")), lambda x: x["s"]), "")
    return dressed.groupBy("d", "t").agg(whole.alias("s")).select("d", "t", F.slice(F.split("s", "\x00"), 2, 2**31 - 1).alias("subs")).withColumn("n", F.size("subs"))


def pseudonymise(docs: DataFrame, key: str) -> DataFrame:
    """``docs`` with entities replaced in the text, and __hf_n (entities replaced)."""
    subs = replaced(docs, key).select(F.col("d").alias("__hf_sd"), F.col("t").alias("__hf_st"), F.col("subs").alias("__hf_subs"), F.col("n").alias("__hf_n"))
    keyed = docs.withColumns({"__hf_d": F.col("doc_id").cast("long"), "__hf_t": F.xxhash64("text")})
    joined = keyed.join(subs, F.col("__hf_d").eqNullSafe(F.col("__hf_sd")) & (F.col("__hf_t") == F.col("__hf_st")), "left")
    pieces = F.split("text", f"(?:{ANY})", -1)
    text = F.array_join(F.zip_with(pieces, F.col("__hf_subs"), lambda a, b: F.concat(a, F.coalesce(b, F.lit("")))), "")
    out = F.when(F.col("__hf_subs").isNull(), F.col("text")).otherwise(text)
    return joined.select(*[F.col(f"`{c}`") for c in docs.columns if c != "text"], out.alias("text"), F.coalesce("__hf_n", F.lit(0)).cast("long").alias("__hf_n"))


def with_surrogates(docs: DataFrame, key: str) -> DataFrame:
    """(doc_id, n_entities, text), one row per document row."""
    return pseudonymise(docs.select("doc_id", "text"), key).select("doc_id", F.col("__hf_n").alias("n_entities"), "text")
