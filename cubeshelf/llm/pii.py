"""Personal data replaced by keyed surrogates, with DataFrame and SQL functions only.

Detected: mail addresses, phone numbers, card and bank account (IBAN) numbers, IPv4 and IPv6
addresses, social-security numbers, access keys and secrets after a telling name, and persons
after an honorific or title; once so named, a person's bare name and bare surname count in
the rest of the text too, and a surname after an honorific is the person of that surname
whom the text names in full. An entity's canonical form (case and separators folded) decides its surrogate, so that all
its mentions agree (coreference); the surrogate is drawn by a keyed digest and has the same
type: digits for digits, letters for letters in the same case, the mention's own
separators, a mail address's last label and a phone's digits before its last ten kept, a card that
passes its check digit stays one that passes, and so does an account number, which keeps its
country; a person gets a name of the honorific's gender (any after a title) in the same
script: Latin, Cyrillic, Greek, Arabic, Han or Hangul.

Collision checks over all distinct entities of the corpus: two entities that drew one
surrogate, or one that drew another's original, draw again, until all are distinct;
persons are compared without case and honorific. Later draws of persons add a keyed surname
of syllables, later draws of mail addresses, phones and secrets more letters or digits, one
more each time, so that a small pool cannot run out. A secret needs a letter or a digit.

Null text stays null, text without entities stays as it is; null and repeated doc_ids and
repeated rows keep their rows; an empty table gives an empty result; all columns pass
through, and only ``text`` is rewritten (working columns carry the reserved prefix ``_pii_``;
an input column ``n_replaced`` gives way to the result's, which counts the patterns' entities).
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F
from pyspark.sql import Window as W

from .common import drop_stage, stage, width

#: Draws after which an entity without a free surrogate is an error.
MOST_DRAWS = 40

_MAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}"
_IP6 = r"(?<![\w:])(?:(?:[0-9a-fA-F]{1,4}:){7}[0-9a-fA-F]{1,4}|(?:[0-9a-fA-F]{1,4}:){2,6}(?::[0-9a-fA-F]{1,4}){1,5})(?![\w:])"
_IBAN = r"(?<!\w)[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?!\w)"
_IP = r"(?<![\w.])(?:\d{1,3}\.){3}\d{1,3}(?!\w|\.\d)"
_PLAIN_PHONE = r"(?<![\w+.-])\d{3}[ .-]\d{3}[ .-]\d{4}(?![\w-])"
_PHONE = r"(?<![\w+])(?:\+\d{1,3}[ .-]?)?\(\d{2,4}\)[ .-]?\d{3,4}[ .-]?\d{3,4}(?!\w)|(?<![\w+])\+\d{1,3}(?:[ .-]?\d{2,4}){2,4}(?!\w)|" + _PLAIN_PHONE
_SSN = r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])"
_CARD = r"(?<![\w.-])\d{4}[ -]?\d{4}[ -]?\d{4}[ -]?\d{1,7}(?!\w)"
_KEY = r"(?<!\w)(?:AKIA|ASIA)[0-9A-Z]{16}(?!\w)"
_SECRET = r"(?<=(?i:token|password|passwd|secret|api_key|apikey)[ ]{0,2}[=:][ ]{0,2}[\"']?)(?=[_\-]*[A-Za-z0-9])[A-Za-z0-9_\-]{8,}"
#: Honorifics by gender, and names to draw from by gender and script.
HONORIFICS = {
    "m": ["Mr", "Herr", "Señor", "Monsieur", "Господин", "Κύριος"],
    "f": ["Mrs", "Ms", "Miss", "Frau", "Señora", "Madame", "Госпожа", "Κυρία"],
    "n": ["Dr", "Prof", "Doctor", "Professor", "Доктор", "Профессор"],
}
NAMES = {
    ("m", "latin"): ["Adam", "Bruno", "Carl", "David", "Emil", "Felix", "Hugo", "Jonas", "Leon", "Marco", "Oscar", "Paul", "Simon", "Tomas", "Victor", "Walter"],
    ("f", "latin"): ["Alma", "Bella", "Clara", "Diana", "Elena", "Flora", "Greta", "Helena", "Iris", "Julia", "Laura", "Maria", "Nora", "Olivia", "Paula", "Sara"],
    ("m", "cyrillic"): ["Андрей", "Борис", "Виктор", "Иван", "Максим", "Николай", "Павел", "Сергей"],
    ("f", "cyrillic"): ["Анна", "Вера", "Елена", "Ирина", "Мария", "Нина", "Ольга", "София"],
    ("s", "latin"): ["Arden", "Becker", "Castell", "Dorn", "Ellis", "Fontan", "Garner", "Hale", "Ibarra", "Keller", "Lorenz", "Morel", "Norden", "Orta", "Prado", "Quint", "Rivera", "Salas", "Thorn", "Ulrich", "Vidal", "Weiss", "Yates", "Zeller"],
    ("s", "cyrillic"): ["Белов", "Волков", "Громов", "Зимин", "Козлов", "Лосев", "Морозов", "Орлов"],
}
_TITLES = "|".join(HONORIFICS["m"] + HONORIFICS["f"] + HONORIFICS["n"])
_PERSON = rf"(?<!\w)(?:{_TITLES})\.? [\p{{Lu}}\p{{Lo}}]\p{{L}}+(?: [\p{{Lu}}\p{{Lo}}]\p{{L}}+)?"
PATTERN = "|".join((_MAIL, _SECRET, _KEY, _IBAN, _IP6, _IP, _PHONE, _SSN, _CARD, _PERSON))
SYLLABLES = {
    "latin": ["ba", "ce", "di", "fo", "gu", "ha", "ke", "li", "mo", "nu", "pa", "re", "si", "to", "vu", "ze"],
    "cyrillic": ["ба", "ве", "ги", "до", "жу", "за", "ке", "ли", "мо", "ну", "па", "ре", "си", "то", "фу", "ха"],
    "greek": ["βα", "γε", "δι", "ζο", "θυ", "κα", "λε", "μι", "νο", "ξυ", "πα", "ρε", "σι", "το", "φυ", "χα"],
    "arabic": ["با", "تي", "جو", "حا", "دي", "رو", "زا", "سي", "شو", "عا", "في", "قو", "كا", "لي", "مو", "نا"],
    "han": ["安", "白", "成", "德", "飞", "国", "海", "佳", "康", "林", "明", "宁", "平", "文", "新", "永"],
    "hangul": ["가", "나", "다", "라", "마", "바", "사", "아", "자", "하", "도", "미", "수", "연", "영", "준"],
}
#: How a name's script is told; Latin otherwise.
SCRIPTS = {"cyrillic": r"\p{IsCyrillic}", "greek": r"\p{IsGreek}", "arabic": r"\p{IsArabic}", "han": r"\p{IsHan}", "hangul": r"\p{IsHangul}"}
#: Draws from which a surrogate grows by a sign a draw.
GROWS = 8
#: Text without any of these holds no entity; it spares most texts the full pattern.
_HINT = rf"[0-9@]|(?i:token|password|passwd|secret|api_?key)|{_TITLES}"


def found(text: Column) -> Column:
    """All entities of a text in order; none for a null."""
    return F.when(text.rlike(_HINT), F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0))).otherwise(F.array().cast("array<string>"))


def kind_of(raw: Column) -> Column:
    whole = lambda p: raw.rlike(rf"^(?:{p})$")
    return (
        F.when(raw.contains("@"), "mail")
        .when(raw.rlike(r"^(?:\d{1,3}\.){3}\d{1,3}$"), "ip")
        .when(raw.rlike(r"^[0-9a-fA-F:]+:[0-9a-fA-F:]+:[0-9a-fA-F:]+$"), "ip6")
        .when(whole(_IBAN.replace(r"(?<!\w)", "").replace(r"(?!\w)", "")), "iban")
        .when(raw.rlike(r"^(?:AKIA|ASIA)[0-9A-Z]{16}$"), "key")
        .when(raw.rlike(r"^\d{3}-\d{2}-\d{4}$"), "ssn")
        .when(raw.rlike(r"^[+(]|^\d{3}[ .-]\d{3}[ .-]\d{4}$"), "phone")
        .when(whole(_PERSON.replace(r"(?<!\w)", "")), "person")
        .when(raw.rlike(r"^\d{4}[ -]?\d{4}[ -]?\d{4}[ -]?\d{1,7}$"), "card")
        .otherwise("secret")
    )


def canonical_of(raw: Column, kind: Column) -> Column:
    person = F.regexp_replace(raw, r"^\S+ ", "")
    said = F.regexp_extract(raw, r"^[^\s.]+", 0)
    gender = F.when(said.isin(HONORIFICS["f"]), "f").when(said.isin(HONORIFICS["n"]), "n").otherwise("m")
    return (
        F.when(kind.isin("mail", "ip6"), F.lower(raw))
        .when(kind == "iban", F.replace(raw, F.lit(" "), F.lit("")))
        .when(kind.isin("phone", "card", "ssn"), F.regexp_replace(raw, r"\D", ""))
        .when(kind == "person", F.concat_ws(":", gender, F.lower(person)))
        .otherwise(raw)
    )


def _digest(key: str, kind: Column, canon: Column, draw: Column, block: Column) -> Column:
    """Keyed digest of nested form: 128 hex digits."""
    inner = F.sha2(F.concat_ws("\x1f", F.lit(key), kind, canon, draw.cast("string"), block.cast("string")), 512)
    return F.sha2(F.concat(F.lit(key), inner), 512)


def _byte(stream: Column, i: Column) -> Column:
    """Number of the i-th pair of hex digits."""
    return F.conv(stream.substr(i * 2 + 1, F.lit(2)), 16, 10).cast("int")


def _pick(names: list[str], n: Column) -> Column:
    return F.element_at(F.array(*map(F.lit, names)), (n % len(names) + 1).cast("int"))


def draw_surrogate(entities: DataFrame, key: str) -> DataFrame:
    """``entities`` (kind, canon, draw, ...) with ``drawn``: of the canonical form's length and
    classes, except persons and addresses. Digests, script and numbers are columns of their own,
    so that each is worked out once."""
    kind, canon, draw = F.col("kind"), F.col("canon"), F.col("draw")
    n = F.length(canon)
    x = entities.withColumn("_pii_streams", F.transform(F.sequence(F.lit(0), (n / 64).cast("int")), lambda b: _digest(key, kind, canon, draw, b)))
    streams = F.col("_pii_streams")
    x = x.withColumn("_pii_bytes", F.transform(F.sequence(F.lit(0), F.lit(63)), lambda i: _byte(F.get(streams, F.lit(0)), i)))
    script = None
    for k, letters in SCRIPTS.items():
        script = F.when(canon.rlike(letters), k) if script is None else script.when(canon.rlike(letters), k)
    x = x.withColumn("_pii_script", F.when(kind == "person", script.otherwise("latin")))
    x = x.withColumn("_pii_syllables", F.try_element_at(F.create_map(*[y for k, v in SYLLABLES.items() for y in (F.lit(k), F.array(*map(F.lit, v)))]), "_pii_script"))
    bytes_ = lambda i: F.get(F.col("_pii_bytes"), i if isinstance(i, Column) else F.lit(i))
    label = n - F.length(F.regexp_extract(canon, r"\.[a-z]+$", 0))
    hexes = canon.rlike(r"^[0-9a-f]+$")
    upper_hexes = canon.rlike(r"^[0-9A-F]+$")
    fixed = F.when(kind == "key", 4).when(kind == "iban", 2).when(kind == "phone", F.greatest(n - 10, F.lit(0))).when(kind == "card", 1).otherwise(0)

    def letter(i: Column) -> Column:
        c = canon.substr(i + 1, F.lit(1))
        b = _byte(F.get(streams, (i / 64).cast("int")), i % 64)
        of = lambda abc: F.lit(abc).substr((b % len(abc) + 1).cast("int"), F.lit(1))
        return (
            F.when((i < fixed) | ((kind == "mail") & (i >= label)), c)
            .when(((kind == "secret") & hexes) | ((kind == "ip6") & c.rlike("[0-9a-f]")), of("0123456789abcdef"))
            .when((kind == "secret") & upper_hexes, of("0123456789ABCDEF"))
            .when(c.rlike("[0-9]"), of("0123456789"))
            .when(c.rlike("[a-z]"), of("abcdefghijklmnopqrstuvwxyz"))
            .when(c.rlike("[A-Z]"), of("ABCDEFGHIJKLMNOPQRSTUVWXYZ"))
            .otherwise(c)
        )

    x = x.withColumn("_pii_plain", F.when(kind.isin("person", "ip"), canon).otherwise(F.array_join(F.transform(F.sequence(F.lit(0), n - 1), letter), "")))
    plain = F.col("_pii_plain")
    signs = lambda abc, at, k: F.array_join(F.transform(F.sequence(F.lit(1), k), lambda i: F.element_at(abc, (bytes_(i + at) % F.size(abc) + 1).cast("int"))), "")
    of = lambda abc: F.array(*map(F.lit, abc))
    more = F.greatest(draw - GROWS + 1, F.lit(1))
    grown = (
        F.when((draw >= GROWS) & (kind == "mail"), F.concat(signs(of("abcdefghijklmnopqrstuvwxyz"), 15, more), plain))
        .when((draw >= GROWS) & (kind == "ip6"), F.replace(plain, F.lit("::"), F.concat(F.lit("::"), signs(of("0123456789abcdef"), 15, F.lit(4)), F.lit(":"))))
        .when((draw >= GROWS) & (kind == "phone"), F.concat(plain, signs(of("0123456789"), 15, more)))
        .when((draw >= GROWS) & (kind == "secret"), F.concat(plain, signs(of("0123456789abcdef"), 15, more)))
        .otherwise(plain)
    )
    num = lambda i: bytes_(i) * 256 + bytes_(i + 1)
    ip = F.concat_ws(".", F.lit(1) + num(0) % 223, num(2) % 256, num(4) % 256, F.lit(1) + num(6) % 254)
    card = F.when(_luhn_rest(canon) == 0, _with_check(plain)).otherwise(plain)
    iban = F.when(_mod97(canon) == 1, _with_iban_check(plain)).otherwise(plain)
    syllables, own = F.col("_pii_syllables"), F.col("_pii_script")
    name, short_name = F.initcap(signs(syllables, 15, draw + 2)), F.initcap(signs(syllables, 10, F.lit(2)))
    listed = lambda g, at: F.when(own == "cyrillic", _pick(NAMES[g, "cyrillic"], num(at))).when(own == "latin", _pick(NAMES[g, "latin"], num(at)))
    given = F.coalesce(F.when(canon.startswith("f:") | (canon.startswith("n:") & (num(8) % 2 == 0)), listed("f", 0)).otherwise(listed("m", 0)), short_name)
    family = listed("s", 4)
    last = F.when((draw < 2) & family.isNotNull(), family).otherwise(F.concat_ws("-", family, name))
    person = F.when(canon.contains(" "), F.concat_ws(" ", given, last)).otherwise(last)
    drawn = F.when(kind == "ip", ip).when(kind == "person", person).when(kind == "card", card).when(kind == "iban", iban).otherwise(grown)
    return x.select(*entities.columns, drawn.alias("drawn"))


_VALUES = "0123456789ABCDEFGHIJKLMNOPQRSTUVWXYZ"


def _mod97(account: Column) -> Column:
    """Remainder of an account number with its first four signs moved to the end, letters as 10 to 35."""
    moved = F.concat(account.substr(F.lit(5), F.length(account)), account.substr(F.lit(1), F.lit(4)))
    value = lambda i: F.position(moved.substr(i, F.lit(1)), F.lit(_VALUES)) - 1
    return F.aggregate(F.sequence(F.lit(1), F.length(moved)), F.lit(0), lambda a, i: (a * F.when(value(i) < 10, 10).otherwise(100) + value(i)).cast("int") % 97)


def _with_iban_check(account: Column) -> Column:
    open_ = F.concat(account.substr(F.lit(1), F.lit(2)), F.lit("00"), account.substr(F.lit(5), F.length(account)))
    return F.concat(account.substr(F.lit(1), F.lit(2)), F.lpad((F.lit(98) - _mod97(open_)).cast("string"), 2, "0"), account.substr(F.lit(5), F.length(account)))


def _luhn_rest(digits: Column) -> Column:
    """Remainder of the check-digit sum; 0 passes."""
    n = F.length(digits)
    one = lambda i: digits.substr(i + 1, F.lit(1)).cast("int")
    return F.aggregate(
        F.sequence(F.lit(0), n - 1),
        F.lit(0),
        lambda a, i: a + F.when((n - 1 - i) % 2 == 0, one(i)).otherwise((one(i) * 2) % 10 + (one(i) * 2 / 10).cast("int")),
        lambda a: a % 10,
    )


def _with_check(digits: Column) -> Column:
    n = F.length(digits)
    body = F.concat(digits.substr(F.lit(1), n - 1), F.lit("0"))
    return F.concat(digits.substr(F.lit(1), n - 1), ((F.lit(10) - _luhn_rest(body)) % 10).cast("int").cast("string"))


def as_mentioned(raw: Column, kind: Column, surrogate: Column) -> Column:
    """The surrogate in the mention's own format."""
    n = F.length(raw)
    digit = lambda i: F.length(F.regexp_replace(raw.substr(F.lit(1), i + 1), r"\D", ""))
    sign = lambda i: F.length(F.replace(raw.substr(F.lit(1), i + 1), F.lit(" "), F.lit("")))
    grouped = F.array_join(F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.when(raw.substr(i + 1, F.lit(1)) == " ", " ").otherwise(surrogate.substr(sign(i), F.lit(1)))), "")
    by_digit = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.when(raw.substr(i + 1, F.lit(1)).rlike(r"\d"), surrogate.substr(digit(i), F.lit(1))).otherwise(raw.substr(i + 1, F.lit(1))))
    by_case = F.transform(F.sequence(F.lit(0), n - 1), lambda i: F.when(raw.substr(i + 1, F.lit(1)).rlike(r"\p{Lu}"), F.upper(surrogate.substr(i + 1, F.lit(1)))).otherwise(surrogate.substr(i + 1, F.lit(1))))
    over = lambda k: surrogate.substr(k + 1, F.length(surrogate))
    shout = F.regexp_replace(raw, r"^\S+ ", "").rlike(r"^[\p{Lu} .-]+$")
    person = F.concat_ws(" ", F.regexp_extract(raw, r"^\S+", 0), F.when(shout, F.upper(surrogate)).otherwise(surrogate))
    return F.when(kind.isin("phone", "card", "ssn"), F.concat(F.array_join(by_digit, ""), over(digit(n - 1)))).when(kind == "mail", F.concat(F.array_join(by_case, ""), over(n))).when(kind == "person", person).when(kind == "iban", grouped).when((kind == "ip6") & (raw == F.upper(raw)), F.upper(surrogate)).otherwise(surrogate)


def assign(entities: DataFrame, key: str) -> DataFrame:
    """(kind, canon, surrogate) of distinct canonical forms, all surrogates distinct."""
    spark = entities.sparkSession
    # dealt by key: drawing is work for all cores, however few bytes the entities have
    base = entities.select("kind", "canon").repartition(width(spark), "kind", "canon").distinct().withColumn("draw", F.lit(0))
    now = stage(draw_surrogate(base, key).withColumnRenamed("drawn", "surrogate"), "surrogates")
    for _ in range(MOST_DRAWS):
        same = W.partitionBy("kind", "surrogate").orderBy("draw", "canon")
        twice = now.select("kind", "canon", F.row_number().over(same).alias("no")).where("no > 1").select("kind", "canon")
        person = F.col("kind") == "person"  # by name alone, whatever the honorific said
        originals = now.select("kind", F.when(person, F.regexp_replace("canon", "^[mfn]:", "")).otherwise(F.col("canon")).alias("plain"))
        taken = now.withColumn("plain", F.when(person, F.lower("surrogate")).otherwise(F.col("surrogate"))).join(originals, ["kind", "plain"], "left_semi").select("kind", "canon")
        again = stage(twice.unionByName(taken).distinct(), "redraw")
        if not again.limit(1).count():
            drop_stage(again)
            return now
        marked = now.join(again.withColumn("again", F.lit(1)), ["kind", "canon"], "left")
        drawn = marked.select("kind", "canon", (F.col("draw") + F.coalesce("again", F.lit(0))).alias("draw"), "surrogate", "again")
        fresh = draw_surrogate(drawn.where("again is not null").select("kind", "canon", "draw"), key).withColumnRenamed("drawn", "surrogate")
        nxt = stage(drawn.where("again is null").select("kind", "canon", "draw", "surrogate").unionByName(fresh), "surrogates")
        drop_stage(now, again)
        now = nxt
    raise RuntimeError("some entities found no free surrogate")


def resolved(mentions: DataFrame) -> DataFrame:
    """``mentions`` (k, raw, kind, canon) with ``short``: whether a surname stands for a person whom
    the text names in full, whose ``canon`` it then gets (of the same gender, or where one has none)."""
    person = F.col("kind") == "person"
    name, gender = F.substring_index("canon", ":", -1), F.substring_index("canon", ":", 1)
    full = mentions.where(person & name.contains(" ")).groupBy("k", F.substring_index(name, " ", -1).alias("family"), gender.alias("gender")).agg(F.min("canon").alias("whole"))
    known = full.groupBy("k", "family").agg(F.map_from_entries(F.sort_array(F.collect_list(F.struct("gender", "whole")))).alias("who"))  # three genders at most
    x = mentions.withColumn("family", F.when(person & ~name.contains(" "), name)).withColumn("gender", gender).join(known, ["k", "family"], "left")
    whole = F.coalesce(F.try_element_at("who", F.col("gender")), F.try_element_at("who", F.lit("n")), F.when(F.col("gender") == "n", F.get(F.map_values("who"), F.lit(0))))
    return x.select("k", "raw", "kind", F.coalesce(whole, "canon").alias("canon"), whole.isNotNull().alias("short"))


def pseudonymise(docs: DataFrame, key: str = "change-this-key") -> DataFrame:
    """``docs`` with ``text`` rewritten and ``n_replaced`` added."""
    kept = [c for c in docs.columns if c != "n_replaced"]
    text = F.col("text")
    # staged with what was found, so that the patterns run over each text once
    base = stage(docs.select(*kept, found(text).alias("_pii_found"), F.struct(F.xxhash64("text").alias("a"), F.sha1(text).alias("b"), F.length("text").alias("n")).alias("_pii_key")), "found")
    has = F.size("_pii_found") > 0
    raws = base.where(has).select(F.col("_pii_key").alias("k"), F.explode(F.array_distinct("_pii_found")).alias("raw")).distinct()
    mentions = stage(resolved(raws.withColumn("kind", kind_of(F.col("raw"))).withColumn("canon", canonical_of(F.col("raw"), F.col("kind")))), "mentions")
    table = assign(mentions, key)
    told = mentions.select("raw", "kind", "canon", "short").distinct().join(table.select("kind", "canon", "surrogate"), ["kind", "canon"])
    mine = F.when(F.col("short"), F.substring_index("surrogate", " ", -1)).otherwise(F.col("surrogate"))
    spelled = told.select("raw", "kind", "canon", "short", as_mentioned(F.col("raw"), F.col("kind"), mine).alias("instead"))
    # a text's own mentions only: bounded by its length
    bare = lambda c: F.regexp_replace(c, r"^\S+ ", "")
    names = F.struct((-F.length(bare("raw"))).alias("n"), bare("raw").alias("raw"), bare("instead").alias("instead"))
    families = F.struct((-F.length(F.substring_index("raw", " ", -1))).alias("n"), F.substring_index("raw", " ", -1).alias("raw"), F.substring_index("instead", " ", -1).alias("instead"))
    of_text = stage(
        mentions.join(spelled, ["raw", "kind", "canon", "short"])
        .groupBy("k")
        .agg(
            F.map_from_entries(F.collect_list(F.struct("raw", "instead"))).alias("_pii_map"),
            # the longest first, so that a whole name goes before its surname
            F.sort_array(F.flatten(F.collect_list(F.when(F.col("kind") == "person", F.when(bare("raw").contains(" "), F.array(names, families)).otherwise(F.array(names)))))).alias("_pii_names"),
        )
        .withColumnRenamed("k", "_pii_key"),
        "spelled",
    )
    drop_stage(mentions, table)
    ents = F.col("_pii_found")
    said = F.transform(F.sequence(F.lit(0), F.size(ents) - 1), lambda i: F.concat(F.element_at("_pii_map", F.get(ents, i)), F.get(F.col("_pii_split"), i + 1)))
    again = F.aggregate("_pii_names", F.col("text"), lambda t, x: F.when(F.contains(t, x["raw"]), F.regexp_replace(t, F.concat(F.lit(r"(?<![\p{L}\p{N}_@.-])"), x["raw"], F.lit(r"(?![\p{L}\p{N}_@-])")), x["instead"])).otherwise(t))
    changed = (
        base.where(has)
        .join(of_text, "_pii_key")
        .withColumn("_pii_split", F.split(text, PATTERN, -1))
        .withColumn("text", F.concat(F.get("_pii_split", F.lit(0)), F.array_join(said, "")))
        .withColumn("text", again)
        .select(*kept, F.size(ents).alias("n_replaced"))
    )
    return base.where(~has).select(*kept, F.lit(0).alias("n_replaced")).unionByName(changed)
