"""Personal data: detection, and replacement by keyed surrogates of the same type and form. DataFrame functions only.

An entity is a kind and a normal form (digits of a phone number, lower-cased mail address, ...). Equal entities get equal surrogates in
all documents (coreference), different ones different surrogates: surrogates are drawn from SHA-256 of key, kind, normal form and
attempt; where two entities draw the same, or one draws what is itself an entity of the corpus, all but the first draw again until none collide; what
is drawn grows with the attempts, so that ends. Family names and mail domains are entities of their own: a person takes the family name's surrogate
whatever stands before it, an address its domain's. The surrogate is then written in the occurrence's own form: separators of numbers, letter
case, script, hyphens. Names behind a title take a given name of the title's gender. Valid card numbers and IBANs stay valid.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import bind, documents, free_name, materialise, release, shielded

KEY = "surrogates-1"

#: Letters by script, as character ranges, and the letters drawn for them (small ones where there are two cases).
SCRIPTS = {
    "latin": ("A-Za-zªºÀ-ÖØ-öø-ʯḀ-ỿ", "abcdefghijklmnopqrstuvwxyz"),
    "cyrillic": ("Ѐ-ԯ", "абвгдежзиклмнопрстуфхцчшщэюя"),
    "greek": ("Ͱ-Ͽἀ-῿", "αβγδεζηθικλμνξοπρστυφχψω"),
    "han": ("々㐀-䶿一-鿿", "".join(chr(0x4E00 + i) for i in range(256))),
    "hiragana": ("ぁ-ゖ", "あいうえおかきくけこさしすせそたちつてとなにぬねのはひふへほまみむめもやゆよらりるれろわん"),
    "katakana": ("ァ-ヺー", "アイウエオカキクケコサシスセソタチツテトナニヌネノハヒフヘホマミムメモヤユヨラリルレロワン"),
    "hangul": ("가-힣", "".join(chr(0xAC00 + 28 * i) for i in range(256))),
    "arabic": ("ؠ-يٱ-ۓ", "ابتثجحخدذرزسشصضطظعغفقكلمنهوي"),
    "hebrew": ("א-ת", "אבגדהוזחטיכלמנסעפצקרשת"),
}
#: The characters of local parts by script, all other letters last.
RUNS = [f"{r}0-9._%+-" for r, _ in SCRIPTS.values()] + [r"\p{L}0-9._%+\-&&[^" + "".join(r for r, _ in SCRIPTS.values()) + "]"]
LOCAL = "|".join(rf"[{r}]++(?<!\.)" for r in RUNS)
DOMAIN = r"@[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?(?:\.[A-Za-z0-9](?:[A-Za-z0-9-]*[A-Za-z0-9])?)*\.[A-Za-z]{2,}"
#: Titles before a name; M only with its point.
TITLES = r"(?:(?:Mrs|Mr|Ms|Miss|Dr|Prof|Herr|Frau|Señora|Señor|Srta|Sra|Sr|Monsieur|Madame|Mme|Mlle|Господин|Госпожа|Κύριος|Κυρία)\.? |M\. )+"
#: The detectors, tried in this order at each place of a text. They define the entities; ANY and UNMAILED find the same in fewer steps.
DETECTORS: dict[str, str] = {
    # the local part ends where the script changes; tried only where an @ ends the run of characters
    "email": rf"(?=[^\s@]++@)(?:{LOCAL}){DOMAIN}",
    "secret": r"(?<![0-9A-Za-z])(?:AKIA[0-9A-Z]{16}|(?:[0-9a-f]{32,64}|[0-9A-F]{32,64}))(?![0-9A-Za-z])",
    "iban": r"(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?: ?[0-9A-Z]{4}){3,7}(?: ?[0-9A-Z]{1,3})?(?![0-9A-Za-z])",
    # 7 to 15 digits after a plus in any groups; an area code in brackets; 3-3-4; a leading 0 with groups, but no dates and no SSN
    "phone": r"(?<![0-9A-Za-z+])\+[0-9](?:\)?[ ./-]?\(?[0-9]){6,14}(?![0-9])|(?<![0-9A-Za-z+])\([0-9]{2,5}\)(?:[ ./-]?[0-9]){5,10}(?![0-9])|(?<![0-9A-Za-z.,+-])(?:1[ .-])?(?:\([0-9]{3}\)|[0-9]{3})[ .-][0-9]{3}[ .-][0-9]{4}(?![ -]?[0-9])|(?<![0-9A-Za-z.,:/+-])(?![0-9]{1,2}[./-][0-9]{1,2}[./-][0-9]{4})(?![0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-]))0[0-9]{1,4}[ ./-][0-9](?:[ ./-]?[0-9]){4,9}(?![ -]?[0-9])",
    "ssn": r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "ip": r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])(?![0-9]|\.[0-9])",
    "ipv6": r"(?<![0-9A-Za-z:.])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?=[0-9A-Fa-f:]*[0-9])(?:[0-9A-Fa-f]{1,4}(?::[0-9A-Fa-f]{1,4}){0,6})?::(?:[0-9A-Fa-f]{1,4}(?::[0-9A-Fa-f]{1,4}){0,6})?)(?![0-9A-Za-z:])",
    "card": r"(?<![0-9A-Za-z])[0-9]{4}[ -][0-9]{6}[ -][0-9]{4,5}(?![0-9])|(?<![0-9A-Za-z])(?:[0-9]{4}[ -]){4}[0-9]{3}(?![0-9])|(?<![0-9A-Za-z])(?:[0-9]{4}[ -]){3}[0-9]{1,7}(?![0-9])|(?<![0-9A-Za-z])[0-9]{13,19}(?![0-9])",
    "person": rf"(?<!\p{{L}}){TITLES}\p{{Lu}}\p{{L}}+(?:-\p{{Lu}}\p{{L}}+)?(?: \p{{Lu}}\p{{L}}+(?:-\p{{Lu}}\p{{L}}+)?)?",
}


def _either(*kinds: str) -> str:
    return "|".join(f"(?:{DETECTORS[k]})" for k in kinds)


def _mail() -> str:
    """The mail detector, tried once for each run of characters that a local part may have, in the script at hand: where the run starts or the last entity
    ended (further inside, the place before would have matched). Runs are taken whole, so long ones cost as many steps as they have characters."""
    tries = [rf"(?=[{r}])(?:\G|(?<![{r}]))[{r}]++" for r in RUNS]
    return rf"(?:(?=[A-Za-z]){tries[0]}|(?=[0-9._%+\-{chr(0x80)}-{chr(0x10FFFF)}])(?:{'|'.join(tries)}))(?<!\.){DOMAIN}"


#: All detectors but mail, by the first character; all but ip's need a place without a letter of A-Z before.
UNMAILED = (
    rf"(?=[0-9A-Za-f+(:ГΚ])(?:(?<![A-Za-z])(?:(?=[0-9+(:])(?:{_either('secret', 'phone', 'ssn', 'ip', 'ipv6', 'card')})"
    rf"|(?=[A-Fa-f])(?:{_either('secret', 'iban', 'ipv6')})|(?=[A-Z])(?:{_either('iban', 'person')})|(?=[ГΚ])(?:{_either('person')}))|(?=[0-9])(?:{_either('ip')}))"
)
ANY = f"(?:{_mail()})|{UNMAILED}"

#: Titles of women, and given names by gender.
WOMEN = r"^(?:Mrs|Ms|Miss|Frau|Señora|Srta|Sra|Madame|Mme|Mlle|Госпожа|Κυρία)"
GIVEN = {
    "f": ["Anna", "Clara", "Elena", "Irene", "Julia", "Laura", "Maria", "Nora", "Olga", "Paula", "Rosa", "Sofia", "Tamara", "Vera", "Linda", "Petra"],
    "m": ["Adam", "Boris", "Daniel", "Emil", "Felix", "Hugo", "Ivan", "Karl", "Leon", "Martin", "Oscar", "Paul", "Robert", "Simon", "Tomas", "Victor"],
}
#: Syllables of surrogate family names, one per hexadecimal digit.
SYLLABLES = ["ba", "de", "fi", "go", "ha", "ke", "li", "mo", "na", "pe", "ri", "so", "ta", "ve", "zu", "lan"]
#: Letters of the other scripts for a b d e f g h i k l m n o p r s t u v z c j x y w q.
LATIN = "abdefghiklmnoprstuvzcjxywq"
CYRILLIC = "абдефгхиклмнопрстувзцйксив"
GREEK = "αβδεφγχικλμνοπρστυβζκιξυωκ"


def entities_of(text: Column) -> Column:
    """The entities of a text in their order; the mail detector is left out where there is no @."""
    return F.when(text.contains("@"), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).otherwise(F.regexp_extract_all(text, F.lit(UNMAILED), F.lit(0)))


def kind_of(entity: Column) -> Column:
    """The first detector that matches the whole entity."""
    out = F.lit(None).cast("string")
    for kind, pattern in reversed(DETECTORS.items()):
        bare = pattern.replace(r"(?<!\p{L})", "")
        out = F.when(entity.rlike(f"^(?:{bare})$"), kind).otherwise(out)
    return out


def normal_form(kind: Column, entity: Column) -> Column:
    digits = F.regexp_replace(entity, "[^0-9]", "")
    return (
        F.when(kind.isin("phone", "ssn", "card"), digits)
        .when(kind == "iban", F.regexp_replace(entity, " ", ""))
        .when(kind == "person", F.concat(F.when(entity.rlike(WOMEN), "f ").otherwise("m "), F.lower(F.regexp_replace(entity, f"^{TITLES}", ""))))
        .otherwise(F.lower(entity))
    )


def _stream(kind: Column, norm: Column, attempt: Column, purpose: str = "") -> Column:
    """Hexadecimal digits drawn for an entity (64 at a time, 128 in all)."""
    seed = F.concat_ws("\u0001", F.lit(KEY + purpose), kind, norm, attempt.cast("string"))
    return F.concat(F.sha2(seed, 256), F.sha2(F.concat(seed, F.lit("\u0001more")), 256))


def _chars(text: Column) -> Column:
    return F.filter(F.split(text, ""), lambda c: c != "")


def _nibble(stream: Column, i: Column) -> Column:
    """A byte of the stream (it repeats after 64)."""
    return F.conv(F.substring(stream, (i % 64) * 2 + 1, F.lit(2)), 16, 10).cast("int")


def _letters(text: Column, stream: Column) -> Column:
    """text with letters and digits drawn anew, everything else and the length kept."""

    def one(c: Column, i: Column) -> Column:
        b = _nibble(stream, i)
        small = F.when(c.rlike("[0-9]"), F.lit("0123456789"))
        for letters, drawn in SCRIPTS.values():
            small = small.when(c.rlike(f"[{letters}]"), F.lit(drawn))
        small = small.otherwise(F.lit(SCRIPTS["latin"][1]))
        new = bind(F.when(c.rlike(r"\p{Lu}"), F.upper(small)).otherwise(small), lambda a: F.substring(a, b % F.length(a) + 1, F.lit(1)))
        return F.when(c.rlike(r"[\p{L}0-9]"), new).otherwise(c)

    return F.array_join(F.transform(_chars(text), one), "")


def _luhn(digits: Column) -> Column:
    """The Luhn sum of a digit string modulo 10."""
    rev = F.transform(_chars(F.reverse(digits)), lambda c: c.cast("int"))
    return F.aggregate(F.transform(rev, lambda d, i: F.when(i % 2 == 0, d).otherwise(F.when(d > 4, 2 * d - 9).otherwise(2 * d))), F.lit(0), lambda a, d: a + d) % 10


def _remainder(iban: Column) -> Column:
    """An IBAN modulo 97, its first four characters moved to the end and letters counted from 10; 1 for a valid one."""
    moved = _chars(F.concat(F.substring(iban, F.lit(5), F.length(iban)), F.substring(iban, 1, 4)))
    value = lambda c: F.when(c.rlike("[0-9]"), c.cast("int")).otherwise(F.ascii(c) - 55)
    return F.aggregate(F.transform(moved, value), F.lit(0), lambda r, v: (r * F.when(v > 9, 100).otherwise(10) + v) % 97)


def _in_script(name: Column, like: Column) -> Column:
    """A Latin name in the script of `like`."""
    return F.when(like.rlike(r"\p{IsCyrillic}"), F.translate(name, LATIN, CYRILLIC)).when(like.rlike(r"\p{IsGreek}"), F.translate(name, LATIN, GREEK)).otherwise(name)


def given_name(norm: Column) -> Column:
    """The given name in a person's normal form, empty where there is none."""
    return F.regexp_extract(norm, r"^[fm] ([^ ]+) ", 1)


def family_names(norm: Column) -> Column:
    """The family name in a person's normal form, or the two that a hyphen joins."""
    return F.split(F.substring_index(norm, " ", -1), "-")


def surrogate(kind: Column, norm: Column, attempt: Column, whole: Column | None = None) -> Column:
    """The surrogate's normal form. whole: what an address's domain or a person's family name has become."""
    whole = F.lit(None).cast("string") if whole is None else whole
    s = _stream(kind, norm, attempt)
    drawn = _letters(norm, s)
    often = F.greatest(attempt - 7, F.lit(0))
    # numbers: the first digit stays (country, card brand); valid card numbers stay valid
    number = F.concat(F.substring(norm, 1, 1), F.substring(drawn, F.lit(2), F.length(norm) - 1))
    body = F.concat(F.substring(number, F.lit(1), F.length(norm) - 1), F.lit("0"))
    valid = F.concat(F.substring(number, F.lit(1), F.length(norm) - 1), ((10 - _luhn(body)) % 10).cast("string"))
    # what has clashed often gets longer
    longer = F.substring(F.translate(F.sha2(s, 256), "0123456789", "ghijklmnop"), F.lit(1), often)
    domain = F.concat(_letters(F.regexp_replace(norm, r"\.[a-z]+$", ""), s), longer, F.regexp_extract(norm, r"(\.[a-z]+)$", 1))
    mail = F.concat(_letters(F.substring_index(norm, "@", 1), s), longer, F.lit("@"), whole)
    octets = F.concat_ws(".", (_nibble(s, F.lit(0)) % 112 + 11).cast("string"), *[(_nibble(s, F.lit(i)) % 254 + 1).cast("string") for i in (1, 2, 3)])
    hexes = F.when(norm.rlike("^akia"), F.concat(F.lit("akia"), _letters(F.substring(norm, 5, 100), s))).otherwise(F.substring(s, F.lit(1), F.length(norm)))
    # hexadecimal digits in the groups of the address, all eight groups where that has clashed often
    groups = F.array_join(F.transform(_chars(norm), lambda c, i: F.when(c == ":", c).otherwise(F.substring(s, i + 1, F.lit(1)))), "")
    ipv6 = F.when(attempt < 8, groups).otherwise(F.concat_ws(":", *[F.substring(s, 4 * i + 1, 4) for i in range(8)]))
    iban = F.concat(F.substring(norm, 1, 2), F.substring(drawn, 3, 100))
    checked = bind(F.concat(F.substring(norm, 1, 2), F.lit("00"), F.substring(drawn, 5, 100)), lambda x: F.concat(F.substring(x, 1, 2), F.lpad((98 - _remainder(x)).cast("string"), 2, "0"), F.substring(x, 5, 100)))
    pick = lambda names: F.element_at(F.array(*map(F.lit, names)), _nibble(s, F.lit(0)) % len(names) + 1)
    syllables = lambda n: F.array_join(F.transform(F.sequence(F.lit(1), n), lambda i: F.element_at(F.array(*map(F.lit, SYLLABLES)), _nibble(s, i) % len(SYLLABLES) + 1)), "")
    # a syllable more at each attempt, so that the space has no end; given names get syllables after some attempts
    family = _in_script(syllables(attempt + 4), norm)
    first = _in_script(F.lower(F.concat(F.when(norm.startswith("f "), pick(GIVEN["f"])).otherwise(pick(GIVEN["m"])), F.when(attempt > 3, syllables(attempt - 3)).otherwise(F.lit("")))), norm)
    person = F.concat(F.substring(norm, 1, 2), F.when(given_name(norm) == "", whole).otherwise(F.concat(first, F.lit(" "), whole)))
    return (
        F.when(kind == "email", mail).when(kind == "domain", domain).when(kind == "secret", hexes).when((kind == "iban") & (_remainder(norm) == 1), checked).when(kind == "iban", iban)
        .when(kind == "ip", octets).when(kind == "ipv6", ipv6).when(kind == "person", person).when(kind == "family", family).when((kind == "card") & (_luhn(norm) == 0), valid).otherwise(number)
    )


def in_form_of(kind: Column, entity: Column, core: Column) -> Column:
    """A surrogate's normal form written like the entity: its separators, letter case, title."""
    seps = F.split(entity, "[0-9]")
    digits = F.concat(F.array_join(F.transform(_chars(core), lambda c, i: F.concat(F.get(seps, i), c)), ""), F.get(seps, F.size(seps) - 1))
    spaced = F.regexp_replace(core, "(.{4})(?=.)", "$1 ")
    title = F.regexp_extract(entity, f"^({TITLES})", 1)
    own, new = F.regexp_replace(entity, f"^{TITLES}", ""), F.substring(core, 3, 200)
    capitals = lambda x: F.array_join(F.transform(F.split(x, "-"), F.initcap), "-")
    named = F.concat(title, F.when((F.upper(own) == own) & (F.length(own) > 1), F.upper(new)).otherwise(capitals(new)))
    upper = (F.upper(entity) == entity) & (F.lower(entity) != entity)
    # letter by letter where the occurrence mixes cases; what is longer stays small
    mixed = bind(_chars(entity), lambda own: F.array_join(F.transform(_chars(core), lambda c, i: F.when(F.coalesce(F.get(own, i).rlike(r"\p{Lu}"), F.lit(False)), F.upper(c)).otherwise(c)), ""))
    cased = F.when(upper, F.upper(core)).when(F.lower(entity) != entity, mixed).otherwise(core)
    return F.when(kind.isin("phone", "ssn", "card"), digits).when((kind == "iban") & entity.contains(" "), spaced).when(kind == "iban", core).when(kind == "person", named).otherwise(cased)


def _drawn(entities: DataFrame) -> DataFrame:
    """(kind, norm, core) for (kind, norm, whole), all cores of a kind different and none of them an entity itself."""
    todo = materialise(entities.select("kind", "norm", "whole").distinct().withColumn("attempt", F.lit(0)), "pii-entities")
    real = todo.select(F.col("kind").alias("_rk"), F.col("norm").alias("_rn"))
    anew = lambda x: x.select("kind", "norm", "whole", "attempt", surrogate(F.col("kind"), F.col("norm"), F.col("attempt"), F.col("whole")).alias("core"))
    table = materialise(anew(todo), "pii-surrogates")
    while True:
        first = W.partitionBy("kind", "core").orderBy("attempt", "norm")
        ranked = table.withColumn("_rank", F.row_number().over(first)).join(real.withColumn("_real", F.lit(True)), (F.col("kind") == F.col("_rk")) & (F.col("core") == F.col("_rn")), "left")
        # a family name alone cannot be drawn again for the person: it is different already
        clash = ((F.col("_rank") > 1) | F.coalesce(F.col("_real"), F.lit(False))) & ((F.col("kind") != "person") | (given_name(F.col("norm")) != ""))
        checked = materialise(ranked.select("kind", "norm", "whole", "attempt", "core", clash.alias("clash")), "pii-checked")
        release(entities.sparkSession, table)
        if checked.where("clash").isEmpty():
            release(entities.sparkSession, todo)
            return checked.select("kind", "norm", "core")
        again = anew(checked.where("clash").withColumn("attempt", F.col("attempt") + 1))
        table = materialise(checked.where("NOT clash").drop("clash").unionByName(again), "pii-surrogates")
        release(entities.sparkSession, checked)


def surrogate_table(entities: DataFrame) -> DataFrame:
    """(kind, norm, core) for the distinct (kind, norm) of `entities`, all cores of a kind different and none of them an entity itself. First simple kinds,
    domains and family names; then addresses and persons, which take theirs over."""
    found = materialise(entities.select("kind", "norm").distinct(), "pii-found")
    kind, norm = F.col("kind"), F.col("norm")
    simple = found.where(~kind.isin("email", "person"))
    domains = found.where(kind == "email").select(F.lit("domain").alias("kind"), F.substring_index(norm, "@", -1).alias("norm"))
    families = found.where(kind == "person").select(F.lit("family").alias("kind"), F.explode(family_names(norm)).alias("norm"))
    first = _drawn(simple.unionByName(domains).unionByName(families).withColumn("whole", F.lit(None).cast("string")))
    parts = found.where(kind == "email").select("kind", "norm", F.lit("domain").alias("_pk"), F.lit(0).alias("_at"), F.substring_index(norm, "@", -1).alias("_part"))
    parts = parts.unionByName(found.where(kind == "person").select("kind", "norm", F.lit("family").alias("_pk"), F.posexplode(family_names(norm)).alias("_at", "_part")))
    named = first.select(F.col("kind").alias("_k"), F.col("norm").alias("_n"), F.col("core").alias("_c"))
    joined = parts.join(named, (F.col("_pk") == F.col("_k")) & (F.col("_part") == F.col("_n"))).groupBy("kind", "norm").agg(F.sort_array(F.collect_list(F.struct("_at", "_c"))).alias("_all"))  # two at most
    second = _drawn(joined.select("kind", "norm", F.array_join(F.transform("_all", lambda x: x["_c"]), "-").alias("whole")))
    return first.where(~kind.isin("domain", "family")).unionByName(second)


def replace_entities(docs: DataFrame, *, text_col: str = "text", report: bool = False) -> DataFrame:
    """docs with every detected entity replaced by its surrogate; with report, also _n_entities (with an underscore more where docs has a column
    of that name).

    Null and empty texts stay as they are; texts of any length are searched whole; equal rows are treated alike; an empty table gives no rows; other
    columns pass through whatever their names.
    """
    names = docs.columns
    docs, own, restored = shielded(docs)
    text = own[text_col]
    found = docs.withColumn("_entities", F.when(text.isNull(), F.array().cast("array<string>")).otherwise(entities_of(text)))
    has = F.size("_entities") > 0
    # only texts with entities are written; the row number becomes fixed by that
    marked = materialise(found.where(has).withColumn("_rid", F.monotonically_increasing_id()), "pii-texts")
    hits = marked.select("_rid", F.posexplode("_entities").alias("_pos", "_entity"))
    kind = kind_of(F.col("_entity"))
    hits = hits.withColumn("kind", kind).withColumn("norm", normal_form(F.col("kind"), F.col("_entity")))
    table = surrogate_table(hits)
    named = table.select(F.col("kind").alias("_k"), F.col("norm").alias("_n"), "core")
    placed = hits.join(named, (F.col("kind") == F.col("_k")) & (F.col("norm") == F.col("_n"))).select("_rid", "_pos", in_form_of(F.col("kind"), F.col("_entity"), F.col("core")).alias("_new"))
    lists = placed.groupBy(F.col("_rid").alias("_rid2")).agg(F.transform(F.sort_array(F.collect_list(F.struct("_pos", "_new"))), lambda x: x["_new"]).alias("_news"))
    gaps = F.split(text, ANY)
    joined = bind(gaps, lambda g: F.array_join(F.transform(g, lambda x, i: F.concat(x, F.coalesce(F.get(F.col("_news"), i), F.lit("")))), ""))
    done = marked.join(lists, F.col("_rid") == F.col("_rid2"))
    counted = lambda n: [n.cast("long").alias(free_name("_n_entities", names))] if report else []
    out = done.select(*[joined.alias(n) if n == text_col else c for n, c in zip(names, restored, strict=True)], *counted(F.size("_entities")))
    rest = found.where(~has).select(*restored, *counted(F.lit(0)))
    return rest.union(out)


def op3_pii_surrogates(spark, sf_dir: str) -> DataFrame:
    docs = documents(spark, sf_dir).select("doc_id", "text")
    return replace_entities(docs, report=True).select("doc_id", F.col("_n_entities").alias("n_entities"), "text")
