"""Personal data to surrogates, by SQL functions alone.

Detected: e-mail addresses, IP addresses, card and account numbers (13 to 19 digits), IBANs, social security
numbers, phone numbers, and names after a title. A surrogate is drawn from a keyed SHA-256 of the canonical
form (lower case, digits only, ...), so the same person or number gets the same surrogate in every document.
It keeps type and format: digits stay digits in the same grouping, letters stay letters of their script and
case, octets stay octets of as many digits, a number that passes the Luhn check still does, a name keeps
gender (from its title), script and number of words.

The key comes with the call, from the setting ``KEY_SETTING``, or is drawn anew for the run: without it a
surrogate cannot be traced by trying all numbers of its format.

Collision checks keep distinct entities distinct. The distinct entities of the corpus are gathered (one
row each, never the documents), and an entity whose surrogate another entity has, or which is itself an
entity of the corpus, draws again until none is left. From draw ``NARROW`` on, every draw is from a larger
space (a digit, letter or name part more), so the draws end even where all numbers of a format are taken.
The few that needed more than one draw go to the documents as a literal map while there are at most
``map_rows`` of them, and by a join beyond that.

Null texts stay null, empty texts empty. Repeated rows get equal texts. Ties in a collision: the smaller
canonical form keeps the surrogate. An empty table gives an empty table. All columns of the input stay.
Host names longer than 127 labels, which cannot exist, are no part of an address.
"""

from __future__ import annotations

import secrets as os_secrets

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from privmine.session import cut_lineage, table

# groups have bounded counts: the JVM's matcher takes stack for every turn of a group
EMAIL = r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}._%+-]++@[\p{L}\p{N}-]++(?:\.[\p{L}\p{N}-]++){0,126}\.\p{L}{2,}"
IPV4 = r"(?<![\p{L}\p{N}.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?![\p{L}\p{N}]|\.\d)"
IPV6 = r"(?<![\p{L}\p{N}:.])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?=[A-Fa-f:]{0,39}[0-9])(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6})(?![\p{L}\p{N}:])"
IBAN = r"(?<![\p{L}\p{N}])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![\p{L}\p{N}])"
CARD = r"(?<![\p{L}\p{N}_.+])(?:(?:\d{4}[ -]){3}\d{1,7}|\d{4}[ -]\d{6}[ -]\d{5})(?![\p{L}\p{N}_])|(?<![\p{L}\p{N}_.+])\d{13,19}(?![\p{L}\p{N}_])"
SSN = r"(?<![\p{L}\p{N}-])\d{3}-\d{2}-\d{4}(?![\p{L}\p{N}-])"
PHONE = r"(?<![\p{L}\p{N}+(-])(?:\+\d{1,3}[ .-]?|0)\d(?:[ .-]\d{2}){4}(?![\p{L}\p{N}])|(?<![\p{L}\p{N}+(-])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)|\d{2,4})[ .-]\d{3,4}[ .-]?\d{3,4}(?![\p{L}\p{N}])|(?<![\p{L}\p{N}])\+\d{8,14}(?![\p{L}\p{N}])"
TITLE_M = r"Mr\.?|Herr|Monsieur|Señor|Sr\.|Г-н|Κύριος"
TITLE_F = r"Mrs\.?|Ms\.?|Miss|Frau|Madame|Mme|Señora|Sra\.|Г-жа|Κυρία"
NAME = rf"(?<![\p{{L}}\p{{N}}])(?:{TITLE_M}|{TITLE_F}) \p{{Lu}}[\p{{L}}'-]+(?: \p{{Lu}}[\p{{L}}'-]+)?"
ANY = "|".join((EMAIL, IBAN, CARD, SSN, IPV4, IPV6, PHONE, NAME))
#: A cheap test that every text with an entity passes.
NEEDS = rf"[0-9@]|(?:{TITLE_M}|{TITLE_F}) \p{{Lu}}"

#: Letters of each script, and names by script and gender.
LETTERS = {
    "Latin": "abcdefghijklmnopqrstuvwxyz", "Cyrillic": "абвгдежзийклмнопрстуфхцчшщэюя", "Greek": "αβγδεζηθικλμνξοπρστυφχψω",
    "Arabic": "ابتثجحخدذرزسشصضطظعغفقكلمنهوي", "Hebrew": "אבגדהוזחטיכלמנסעפצקרשת", "Hangul": "가나다라마바사아자차카타파하", "Han": "安白成大方高海江林明南平青山天文小新雨远",
}
GIVEN = {
    "Latin": {"m": "Adam Bruno Carl David Emil Felix Georg Hugo Ivan Jonas Karl Leon Martin Nils Oscar Paul Robert Simon Thomas Victor", "f": "Alice Berta Clara Diana Emma Fiona Greta Helen Irene Julia Karin Laura Maria Nora Olga Paula Rosa Sara Teresa Vera"},
    "Cyrillic": {"m": "Алексей Борис Виктор Григорий Денис Егор Иван Кирилл Максим Николай", "f": "Анна Вера Галина Дарья Елена Жанна Ирина Ксения Лидия Мария"},
    "Greek": {"m": "Αλέξης Γιώργος Δημήτρης Ηλίας Κώστας Λεωνίδας Μάρκος Νίκος Πέτρος Σταύρος", "f": "Άννα Βασιλική Γεωργία Δήμητρα Ελένη Ζωή Ιωάννα Κατερίνα Μαρία Σοφία"},
}
FAMILY = {
    "Latin": "Abel Bauer Costa Duval Ebert Fabre Garner Hansen Ibarra Jansen Keller Lambert Moreau Novak Olsen Perrin Quint Ramos Silva Torres Ullman Vidal Weber Xavier Young Zeller",
    "Cyrillic": "Белов Волков Громов Дубов Егоров Жуков Зайцев Королёв Лебедев Морозов",
    "Greek": "Αγγέλου Βασιλείου Γεωργίου Δημητρίου Ηλίου Καρράς Λαμπρού Μακρή Νικολάου Παππά",
}

KEY_SETTING = "spark.privmine.surrogate.key"
MAP_ROWS = 500
#: Draws that keep the format exactly.
NARROW = 8


def session_key(spark: SparkSession) -> str:
    return spark.conf.get(KEY_SETTING, None) or os_secrets.token_hex(32)


def kind_of(e: Column) -> Column:
    out = F.when(e.contains("@"), "email").when(e.rlike(rf"^(?:{TITLE_M}) "), "name_m").when(e.rlike(rf"^(?:{TITLE_F}) "), "name_f")
    return out.when(e.rlike(f"^(?:{IBAN})$"), "iban").when(e.rlike(r"^\d{3}-\d{2}-\d{4}$"), "ssn").when(e.rlike(f"^(?:{IPV4})$"), "ip").when(e.rlike(f"^(?:{IPV6})$"), "ip6").when(e.rlike(f"^(?:{CARD})$"), "card").otherwise("phone")


def canonical(e: Column, kind: Column) -> Column:
    """What all spellings of an entity share."""
    bare = F.regexp_replace(e, rf"^(?:{TITLE_M}|{TITLE_F}) ", "")
    return F.when(kind.isin("email", "ip6"), F.lower(e)).when(kind.startswith("name"), F.lower(bare)).when(kind == "ip", e).when(kind == "iban", F.regexp_replace(e, " ", "")).otherwise(F.regexp_replace(e, "[^0-9]", ""))


def with_entities(docs: DataFrame, text_col: str, distinct: bool = False) -> DataFrame:
    """Adds ``_pii_found``: array of (word, kind, canon). Three projections, so that each part is computed once."""
    text = F.col(text_col)
    words = F.when(text.rlike(NEEDS), F.regexp_extract_all(text, F.lit(ANY), F.lit(0))).otherwise(F.array().cast("array<string>"))
    kinds = docs.withColumn("_pii_found", F.array_distinct(words) if distinct else words).withColumn("_pii_found", F.transform("_pii_found", lambda e: F.struct(e.alias("word"), kind_of(e).alias("kind"))))
    return kinds.withColumn("_pii_found", F.transform("_pii_found", lambda s: F.struct(s["word"].alias("word"), s["kind"].alias("kind"), canonical(s["word"], s["kind"]).alias("canon"))))


def draw(seed: Column, below) -> Column:
    """A number from 0 to ``below`` - 1."""
    below = below if isinstance(below, Column) else F.lit(below)
    return F.pmod(F.conv(F.substring(F.sha2(seed, 256), 1, 12), 16, 10).cast("long"), below.cast("long"))


def pick(words: str, seed: Column) -> Column:
    split = words.split() if " " in words else list(words)
    return F.element_at(F.lit(split), (draw(seed, len(split)) + 1).cast("int"))


def respell(word: Column, seed: Column) -> Column:
    """Each digit by a digit and each small letter by one of its script; the rest stays."""

    def char(c: Column, i: Column) -> Column:
        own = F.concat(seed, F.lit("/"), i.cast("string"))
        out = F.when(c.rlike("[0-9]"), draw(own, 10).cast("string")).when(c.rlike("[A-Z]"), F.upper(pick(LETTERS["Latin"], own)))
        for script, letters in LETTERS.items():
            out = out.when(c.rlike(rf"\p{{Is{script}}}"), pick(letters, own))
        return out.when(c.rlike(r"\p{L}"), pick(LETTERS["Latin"], own)).otherwise(c)

    return F.array_join(F.transform(F.split(word, ""), char), "")


def luhn(digits: Column) -> Column:
    """The Luhn sum modulo ten; 0 if the number passes."""
    n = F.length(digits)
    return (
        F.aggregate(
            F.sequence(F.lit(1), n),
            F.lit(0),
            lambda acc, i: acc + F.when((n - i) % 2 == 1, F.pmod(F.substring(digits, i, F.lit(1)).cast("int") * 2 - 1, F.lit(9)) + 1 - F.when(F.substring(digits, i, F.lit(1)) == "0", 9).otherwise(0)).otherwise(F.substring(digits, i, F.lit(1)).cast("int")),
        )
        % 10
    )


def octets(ip: Column, seed: Column) -> Column:
    def one(o: Column, i: Column) -> Column:
        own = F.concat(seed, F.lit("/"), i.cast("string"))
        return F.when(F.length(o) == 1, draw(own, 9) + 1).when(F.length(o) == 2, draw(own, 90) + 10).otherwise(draw(own, 155) + 100).cast("string")

    return F.array_join(F.transform(F.split(ip, r"\."), one), ".")


def script_of(name: Column) -> Column:
    return F.when(name.rlike(r"\p{IsCyrillic}"), "Cyrillic").when(name.rlike(r"\p{IsGreek}"), "Greek").otherwise("Latin")


def name_surrogate(kind: Column, canon: Column, key: Column, attempt: Column) -> Column:
    """As many words; family names grow by a part with a hyphen, so that a small stock of names never runs out."""
    words, script = F.split(canon, " "), script_of(canon)

    def of(table_: dict, word: Column, label: str, part: Column | None = None) -> Column:
        out = None
        # the first draw goes by the word alone, so that a family name is the same for all its bearers
        seed = F.when((attempt == 0) & (F.lit(1) if part is None else part).eqNullSafe(1), F.concat_ws("|", key, F.lit(label), word)).otherwise(F.concat_ws("|", key, F.lit(label), canon, attempt.cast("string"), *([] if part is None else [part.cast("string")])))
        for s in GIVEN:
            if label == "given":
                value = F.when(kind == "name_m", pick(table_[s]["m"], seed)).otherwise(pick(table_[s]["f"], seed))
            else:
                value = pick(table_[s], seed)
            out = F.when(script == s, value) if out is None else out.when(script == s, value)
        return out

    parts = F.sequence(F.lit(1), (F.lit(1) + F.floor(attempt / 2)).cast("int"))
    family = F.array_join(F.transform(parts, lambda i: of(FAMILY, F.element_at(words, -1), "family", i)), "-")
    given = F.when(F.size(words) > 1, of(GIVEN, F.element_at(words, 1), "given"))
    return F.concat_ws(" ", given, family)


def surrogate(kind: Column, canon: Column, key: str, attempt: Column) -> Column:
    """The surrogate of a canonical form, itself canonical but for the case of names."""
    secret = F.lit(key)
    seed = F.concat_ws("|", secret, kind, canon, attempt.cast("string"))
    wider = F.greatest(attempt - NARROW, F.lit(0)).cast("int")
    more = lambda char: F.when(wider > 0, respell(F.repeat(F.lit(char), wider), F.concat(seed, F.lit("+")))).otherwise("")
    local, host = F.substring_index(canon, "@", 1), F.substring_index(canon, "@", -1)
    label, top = F.substring_index(host, ".", 1), F.substring_index(host, ".", -1)
    email = F.concat(respell(local, seed), more("a"), F.lit("@"), respell(label, F.concat_ws("|", secret, F.lit("host"), host)), F.lit(".example."), top)
    n = F.length(canon)
    body = F.concat(respell(F.substring(canon, F.lit(1), n - 1), seed), more("0"))
    # the last digit that keeps a valid number valid: what is missing to ten
    passing = F.concat(body, F.pmod(F.lit(10) - luhn(F.concat(body, F.lit("0"))), F.lit(10)).cast("string"))
    whole = F.concat(respell(canon, seed), more("0"))
    card = F.when(luhn(canon) == 0, passing).otherwise(whole)
    prefix = F.when(n > 10, n - 10).otherwise(0)
    phone = F.concat(F.substring(canon, F.lit(1), prefix), respell(F.substring(canon, prefix + 1, n), seed), more("0"))
    iban = F.concat(F.substring(canon, 1, 2), respell(F.substring(canon, F.lit(3), n), seed), more("0"))
    # addresses: octets of any length, and a port that grows, once those of as many digits are taken
    four = F.when(wider == 0, octets(canon, seed)).otherwise(F.concat(octets(F.lit("100.100.100.100"), seed), F.when(wider > 4, F.concat(F.lit(":"), more("0"))).otherwise("")))
    six = F.when(wider == 0, hexadecimal(canon, seed)).otherwise(hexadecimal(F.lit(":".join(["0000"] * 8)), seed))
    out = F.when(kind == "email", email).when(kind == "ip", four).when(kind == "ip6", six).when(kind == "card", card).when(kind == "phone", phone).when(kind == "iban", iban).when(kind == "ssn", whole)
    return out.otherwise(name_surrogate(kind, canon, secret, attempt))


def hexadecimal(address: Column, seed: Column) -> Column:
    """Each hexadecimal digit by another."""
    return F.array_join(F.transform(F.split(address, ""), lambda c, i: F.when(c == ":", c).otherwise(pick("0123456789abcdef", F.concat(seed, F.lit("/"), i.cast("string"))))), "")


def in_format(e: Column, kind: Column, made: Column) -> Column:
    """The surrogate in the spelling of this occurrence."""
    pattern = F.when(kind == "iban", "[^A-Za-z0-9]").otherwise("[^0-9]")
    spread = F.array_join(
        F.transform(F.split(e, ""), lambda c, i: F.when(F.regexp_replace(c, pattern, "") == "", c).otherwise(F.substring(made, F.length(F.regexp_replace(F.substring(e, F.lit(1), i + 1), pattern, "")), F.lit(1)))), ""
    )
    digits = F.length(F.regexp_replace(e, pattern, ""))
    spread = F.concat(spread, F.substring(made, digits + 1, F.length(made)))
    title = F.regexp_extract(e, rf"^(?:{TITLE_M}|{TITLE_F}) ", 0)
    bare = F.regexp_replace(e, rf"^(?:{TITLE_M}|{TITLE_F}) ", "")
    name = F.concat(title, F.when((bare == F.upper(bare)) & (F.length(bare) > 1), F.upper(made)).otherwise(made))
    email = F.when((e == F.upper(e)) & (e != F.lower(e)), F.upper(made)).otherwise(made)
    return F.when(kind.isin("email", "ip6"), email).when(kind == "ip", made).when(kind.startswith("name"), name).otherwise(spread)


def collided(docs: DataFrame, text_col: str, key: str) -> DataFrame:
    """(kind, canon, attempt) of the entities that need more than the first draw."""
    found = with_entities(docs.select(text_col), text_col, distinct=True).select(F.explode("_pii_found").alias("e"))
    every = cut_lineage(found.select("e.kind", "e.canon").distinct().withColumn("made", surrogate(F.col("kind"), F.col("canon"), key, F.lit(0))))
    real = every.select("kind", F.col("canon").alias("made"))

    def winners(drawn: DataFrame) -> DataFrame:
        """The smallest entity of each surrogate that is no entity itself."""
        names = F.when(F.col("kind").startswith("name"), F.lower("made")).otherwise(F.col("made"))
        free = drawn.join(real.withColumnsRenamed({"made": "_m", "kind": "_k"}), (F.col("kind") == F.col("_k")) & (names == F.col("_m")), "left_anti")
        return free.groupBy("kind", "made").agg(F.min("canon").alias("canon"))

    held = winners(every)
    waiting = cut_lineage(every.join(held, ["kind", "canon"], "left_anti").select("kind", "canon"))
    settled = None
    attempt = 0
    while waiting.limit(1).count():
        attempt += 1
        drawn = waiting.withColumn("made", surrogate(F.col("kind"), F.col("canon"), key, F.lit(attempt)))
        taken = held.select("kind", "made")
        new = cut_lineage(winners(drawn.join(taken, ["kind", "made"], "left_anti")))
        held = held.unionByName(new)
        done = new.select("kind", "canon", F.lit(attempt).alias("attempt"))
        settled = done if settled is None else settled.unionByName(done)
        waiting = cut_lineage(waiting.join(new, ["kind", "canon"], "left_anti"))
    return settled if settled is not None else docs.sparkSession.createDataFrame([], "kind string, canon string, attempt int")


def pseudonymise(docs: DataFrame, text_col: str = "text", key: str | None = None, map_rows: int = MAP_ROWS, n_found: str | None = None) -> DataFrame:
    """``docs`` with surrogates in ``text_col``; ``n_found`` names a column for the number of entities."""
    key = key or session_key(docs.sparkSession)
    again = collided(docs, text_col, key)
    few = again.limit(map_rows + 1).collect()
    text, columns = F.col(text_col), docs.columns
    out = with_entities(docs, text_col)
    draws = lambda kind, canon: F.concat_ws("|", kind, canon)
    if not few:
        attempt_of = lambda kind, canon: F.lit(0)
    elif len(few) <= map_rows:
        known = F.create_map(*[F.lit(x) for r in few for x in (f"{r['kind']}|{r['canon']}", r["attempt"])])
        attempt_of = lambda kind, canon: F.coalesce(F.try_element_at(known, draws(kind, canon)), F.lit(0))
    else:
        # the text's own bytes stand for it: equal texts have equal draws
        hashes = {f"_pii_hash{k}": F.xxhash64(F.lit(k), text) for k in (1, 2)}
        keyed = docs.where(text.rlike(NEEDS)).select(text, *[h.alias(n) for n, h in hashes.items()]).dropDuplicates(list(hashes))
        pairs = with_entities(keyed, text_col, distinct=True).select(*hashes, F.explode("_pii_found").alias("_e")).select(*hashes, "_e.kind", "_e.canon")
        maps = pairs.join(again, ["kind", "canon"]).groupBy(*hashes).agg(F.map_from_entries(F.collect_set(F.struct(draws(F.col("kind"), F.col("canon")), "attempt"))).alias("_pii_again"))
        out = out.withColumns(hashes).join(maps, list(hashes), "left")
        attempt_of = lambda kind, canon: F.coalesce(F.try_element_at(F.col("_pii_again"), draws(kind, canon)), F.lit(0))

    made = F.transform("_pii_found", lambda s: F.struct(s["word"].alias("word"), s["kind"].alias("kind"), surrogate(s["kind"], s["canon"], key, attempt_of(s["kind"], s["canon"])).alias("made")))
    out = out.withColumn("_pii_made", made)
    made = F.transform("_pii_made", lambda s: in_format(s["word"], s["kind"], s["made"]))
    rebuilt = F.array_join(F.zip_with(F.split(text, ANY, -1), F.concat(made, F.array(F.lit(""))), lambda gap, e: F.concat(gap, e)), "")
    changed = F.when(F.size("_pii_found") > 0, rebuilt).otherwise(text)
    extra = [F.size("_pii_found").cast("long").alias(n_found)] if n_found else []
    return out.select(*[changed.alias(c) if c == text_col else F.col(c) for c in columns], *extra)


def op2_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    return pseudonymise(docs, n_found="n_entities").select("doc_id", "text", "n_entities")
