"""PII surrogates: detected entities are replaced by keyed look-alikes.

A surrogate has the type, script, gender and format of what it replaces: digits stay
digits, letters stay letters of their case, separators stay in place, card numbers keep
their issuer digit and a valid check digit, addresses stay addresses, names keep the
gender and script of the first name. It follows from a key, the kind and the entity's
canonical form, so all mentions of an entity in the corpus get one surrogate.

Distinctness is checked, not hoped for: surrogates that meet each other or a real
entity are drawn again until none does. Only DataFrame functions are used; texts
without entities are never shuffled.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import staged, table

# First names by script and gender.
FIRST_NAMES = {
    ("latin", "f"): ["Mary", "Anna", "Maria", "Laura", "Julia", "Emma", "Sophie", "Claire", "Carmen", "Ingrid", "Elena", "Sarah", "Jennifer", "Linda", "Patricia", "Barbara", "Susan", "Jessica", "Karen", "Nancy", "Elizabeth", "Margaret", "Sandra", "Emily", "Michelle", "Amanda", "Olivia", "Isabella", "Charlotte", "Amelia", "Katharina", "Petra", "Sabine", "Monika", "Isabelle", "Camille", "Juliette", "Lucia", "Pilar", "Dolores"],
    ("latin", "m"): ["John", "Peter", "Thomas", "Paul", "Carlos", "Hans", "Pierre", "Michael", "David", "Lukas", "Martin", "James", "Robert", "William", "Richard", "Joseph", "Charles", "Christopher", "Daniel", "Matthew", "Anthony", "Andrew", "Steven", "Kevin", "Brian", "George", "Edward", "Henry", "Oliver", "Samuel", "Klaus", "Stefan", "Wolfgang", "Philippe", "Antoine", "Laurent", "Javier", "Miguel", "Pablo", "Diego"],
    ("cyrillic", "f"): ["Анна", "Мария", "Елена", "Ольга", "Наталья", "Ирина", "Татьяна", "Светлана", "Екатерина", "Юлия", "Галина", "Дарья", "Ксения", "Людмила", "Марина", "Полина"],
    ("cyrillic", "m"): ["Иван", "Пётр", "Сергей", "Алексей", "Дмитрий", "Николай", "Александр", "Андрей", "Михаил", "Владимир", "Евгений", "Павел", "Максим", "Олег", "Юрий", "Виктор"],
}
# Titles before a surname, by script and gender.
TITLES = {("latin", "f"): ["Mrs", "Ms", "Miss"], ("latin", "m"): ["Mr", "Dr", "Prof"], ("cyrillic", "f"): ["г-жа"], ("cyrillic", "m"): ["г-н"]}
SYLLABLES = {
    "latin": ["ba", "cor", "den", "fal", "gar", "hol", "kin", "lan", "mer", "nor", "pel", "ros", "sal", "tor", "ver", "wil"],
    "cyrillic": ["ба", "вор", "гал", "дам", "жер", "зор", "кол", "лад", "мир", "ник", "пол", "рог", "сав", "тур", "фед", "хар"],
}
SURNAME_END = {("latin", "f"): "son", ("latin", "m"): "son", ("cyrillic", "f"): "ова", ("cyrillic", "m"): "ов"}

_SURNAME = r"(?:\p{Lu}['\u2019])?\p{Lu}\p{Ll}+(?:[\-'\u2019]\p{Lu}\p{Ll}+){0,2}(?![\p{L}])"
_NAMES = "|".join(n for names in FIRST_NAMES.values() for n in names)
_TITLES = "|".join(t for titles in TITLES.values() for t in titles)
# What is detected, in order of precedence. Every run of characters is
# tried from its first one only and repeated groups are bounded: the time is linear in
# the text, and the matcher's stack does not grow with it.
KINDS = {
    "email": r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]++@[A-Za-z0-9][A-Za-z0-9.\-]*\.[A-Za-z]{2,}",
    "aws_key": r"(?<![A-Za-z0-9])AKIA[0-9A-Z]{16}(?![A-Za-z0-9])",
    "hex_key": r"(?<![A-Za-z0-9])(?=[0-9a-f]*[a-f])(?=[a-f]*[0-9])[0-9a-f]{32,64}(?![A-Za-z0-9])",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ip6": r"(?<![\w:.])(?:(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}|(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,6})(?![\w:])",
    "ip": r"(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?![\d]|\.\d)",
    "phone": r"(?<![\w+])\+\d{1,3}[ \-.]?\(?\d{1,4}\)?(?:[ \-.]?\d{2,4}){2,4}(?!\w)|(?<![\w(])\(\d{3}\) ?\d{3}[ \-.]\d{4}(?!\w)|(?<![\w\-.])\d{3}[\-.]\d{3}[\-.]\d{4}(?![\w\-])",
    "ssn": r"(?<![\w\-])\d{3}-\d{2}-\d{4}(?![\w\-])",
    "card": r"(?<![\w\-])(?:\d{4}[ \-]?){3}\d{1,7}(?!\w)",
    "titled": r"(?<![\p{L}])(?:" + _TITLES + r")\.? " + _SURNAME,
    "name": r"(?<![\p{L}])(?:" + _NAMES + ") " + _SURNAME,
}
# all kinds but IP addresses need that no letter stands before; asked once, it spares most places
PATTERN = r"(?<![\p{L}])(?:" + "|".join(f"(?:{p})" for k, p in KINDS.items() if k != "ip") + f")|(?:{KINDS['ip']})"
#: Every entity holds a digit, one of these marks, or a capital behind a space and a small letter.
MARKS = ("@", "AKIA", "::", *(f"{t}. " for titles in TITLES.values() for t in titles))
HINTS = ("[0-9]", r" (?<=\p{Ll} )\p{Lu}")
DIGITS_ONLY = ("phone", "ssn", "card")
POURED = (*DIGITS_ONLY, "iban")
DEFAULT_KEY = "surrogates-1"
#: Draws; from WIDEN on surrogates grow, one character for each four draws, so that a
#: format all of whose values are taken does not stop the work.
MAX_ROUNDS, WIDEN = 60, 4


def _holds_entity(text: Column) -> Column:
    marked = F.lit(False)
    for m in MARKS:
        marked = marked | text.contains(m)
    for h in HINTS:
        marked = marked | text.rlike(h)
    return F.coalesce(marked & text.rlike(PATTERN), F.lit(False))


def _kind(entity: Column) -> Column:
    out = F.lit("name")
    for kind, pattern in reversed(list(KINDS.items())):
        out = F.when(entity.rlike(f"^(?:{pattern})$"), F.lit(kind)).otherwise(out)
    return out


def _canonical(kind: Column, entity: Column) -> Column:
    return (
        F.when(kind.isin(*DIGITS_ONLY), F.regexp_replace(entity, r"\D", ""))
        .when(kind.isin("email", "hex_key", "ip6"), F.lower(entity))
        .when(kind == "iban", F.replace(entity, F.lit(" "), F.lit("")))
        .when(kind == "titled", F.replace(entity, F.lit(". "), F.lit(" ")))
        .otherwise(entity)
    )


def _draw(digest: Column, i: Column, n: int) -> Column:
    """The i-th number below n of the stream that a digest gives."""
    return F.pmod(F.xxhash64(digest, i), F.lit(n)).cast("int")


def _pick(values: list[str], index: Column) -> Column:
    return F.get(F.array(*[F.lit(v) for v in values]), index)


def _substituted(canonical: Column, digest: Column, fixed: Column, letters: int) -> Column:
    """Every digit and letter behind the first `fixed` characters is drawn anew."""
    chars = F.split(canonical, "")
    lower, upper = F.lit("abcdefghijklmnopqrstuvwxyz"), F.lit("ABCDEFGHIJKLMNOPQRSTUVWXYZ")

    def one(c: Column, i: Column) -> Column:
        drawn = (
            F.when(c.rlike("[0-9]"), _draw(digest, i, 10).cast("string"))
            .when(c.rlike("[a-z]"), F.substring(lower, _draw(digest, i, letters) + 1, F.lit(1)))
            .when(c.rlike("[A-Z]"), F.substring(upper, _draw(digest, i, letters) + 1, F.lit(1)))
            .otherwise(c)
        )
        return F.when(i < fixed, c).otherwise(drawn)

    return F.array_join(F.transform(chars, one), "")


def _luhn(digits: Column) -> Column:
    """Digits with the last replaced by the check digit."""
    body = F.expr("0")
    rev = F.reverse(F.split(F.substring(digits, F.lit(1), F.length(digits) - 1), ""))
    doubled = F.transform(rev, lambda c, i: F.when(i % 2 == 0, (c.cast("int") * 2) % 10 + F.floor(c.cast("int") * 2 / 10)).otherwise(c.cast("int")).cast("int"))
    total = F.aggregate(doubled, body.cast("int"), lambda a, x: a + x)
    return F.concat(F.substring(digits, F.lit(1), F.length(digits) - 1), ((10 - total % 10) % 10).cast("string"))


def _extra(alphabet: str, digest: Column, attempt: Column) -> Column:
    """The characters by which a late draw is longer."""
    n = F.greatest(F.floor((attempt - WIDEN) / 4) + 1, F.lit(0)).cast("int")
    drawn = F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), lambda j: F.substring(F.lit(alphabet), _draw(digest, j + 1000, len(alphabet)) + 1, F.lit(1)))
    return F.when(n > 0, F.array_join(drawn, "")).otherwise(F.lit(""))


def _iban(value: Column) -> Column:
    """The value with the check digits that it needs (remainder 98 of 97)."""

    def step(acc: Column, c: Column) -> Column:
        return F.when(c.rlike("[0-9]"), (acc * 10 + c.cast("int")) % 97).otherwise((acc * 100 + F.ascii(c) - 55) % 97).cast("int")

    country, rest = F.substring(value, 1, 2), F.substring(value, F.lit(5), F.length(value))
    turned = F.concat(rest, country, F.lit("00"))
    left = F.aggregate(F.split(turned, ""), F.lit(0), step)
    return F.concat(country, F.lpad((F.lit(98) - left).cast("string"), 2, "0"), rest)


def _surname(script: str, gender: str, digest: Column, attempt: Column, first: int) -> Column:
    parts = SYLLABLES[script]
    three = [_pick(parts, _draw(digest, F.lit(first + j), len(parts))) for j in range(3)]
    more = F.greatest(F.floor((attempt - 4) / 2) + 1, F.lit(0)).cast("int")
    added = F.transform(F.sequence(F.lit(1), F.greatest(more, F.lit(1))), lambda j: _pick(parts, _draw(digest, j + first + 100, len(parts))))
    added = F.when(more > 0, F.array_join(added, "")).otherwise(F.lit(""))
    return F.concat(F.initcap(F.concat(*three, added)), F.lit(SURNAME_END[script, gender]))


def _person(canonical: Column, digest: Column, attempt: Column, leads: dict, keep_lead: bool) -> Column:
    """First name (drawn) or title (kept) and a surname, of the lead's script and gender;
    a surname of two parts gets two."""
    lead = F.substring_index(canonical, " ", 1)
    out = F.lit(None).cast("string")
    for (script, gender), own in leads.items():
        surname = _surname(script, gender, digest, attempt, 1)
        double = F.concat(surname, F.lit("-"), _surname(script, gender, digest, attempt, 5))
        front = lead if keep_lead else _pick(FIRST_NAMES[script, gender], _draw(digest, F.lit(0), len(FIRST_NAMES[script, gender])))
        whole = F.concat(front, F.lit(" "), F.when(F.substring_index(canonical, " ", -1).contains("-"), double).otherwise(surname))
        out = F.when(lead.isin(*own), whole).otherwise(out)
    return out


def _surrogate(kind: Column, canonical: Column, attempt: Column, key: str) -> Column:
    digest = F.sha2(F.concat_ws("|", F.lit(key), kind, canonical, attempt.cast("string")), 256)
    size = F.length(canonical)
    top = size - F.length(F.substring_index(canonical, ".", -1))
    letters, digits = (_extra(x, digest, attempt) for x in ("abcdefghijklmnopqrstuvwxyz", "0123456789"))
    email = F.concat(letters, _substituted(F.substring(canonical, F.lit(1), top), digest, F.lit(0), 26), F.substring(canonical, top + 1, size))
    ip = F.concat_ws(".", *[(_draw(digest, F.lit(j), 254) + 1).cast("string") for j in range(4)])
    ip6 = F.concat_ws(":", F.lit("2001:db8"), *[F.substring(digest, 4 * j + 1, 4) for j in range(6)])
    late = attempt >= WIDEN
    plain = F.when(canonical.rlike("^1?[0-9]{10}$"), size - 10).otherwise(F.lit(2))
    return (
        F.when(kind == "email", email)
        .when(kind == "ip", F.when(late, ip6).otherwise(ip))
        .when(kind == "ip6", F.when(late, ip6).otherwise(_substituted(canonical, digest, F.lit(0), 6)))
        .when(kind == "hex_key", _substituted(canonical, digest, F.lit(0), 6))
        .when(kind == "aws_key", _substituted(canonical, digest, F.lit(4), 26))
        .when(kind == "iban", _iban(_substituted(canonical, digest, F.lit(2), 26)))
        .when(kind == "card", _luhn(_substituted(canonical, digest, F.lit(1), 26)))
        .when(kind == "phone", F.concat(_substituted(canonical, digest, F.when(late, F.lit(0)).otherwise(plain), 26), digits))
        .when(kind == "ssn", F.concat(_substituted(canonical, digest, F.lit(0), 26), digits))
        .when(kind == "titled", _person(canonical, digest, attempt, TITLES, True))
        .otherwise(_person(canonical, digest, attempt, FIRST_NAMES, False))
    )


def _poured(entity: Column, values: Column) -> Column:
    """The letters and digits of `values` in the places of the entity's own; what is over
    stands at the end."""
    zero = F.struct(F.lit("").alias("s"), F.lit(0).alias("n"))

    def step(acc: Column, c: Column) -> Column:
        own = c.rlike("[0-9A-Z]")
        put = F.when(own, F.substring(values, acc["n"] + 1, F.lit(1))).otherwise(c)
        return F.struct(F.concat(acc["s"], put).alias("s"), (acc["n"] + own.cast("int")).alias("n"))

    return F.aggregate(F.split(entity, ""), zero, step, lambda acc: F.concat(acc["s"], F.substring(values, acc["n"] + 1, F.length(values))))


def surrogate_table(entities: DataFrame, key: str = DEFAULT_KEY) -> DataFrame:
    """Distinct (kind, canonical) -> with surrogate: one to one, and never a real entity.

    Draws that meet are repeated by all but one; where a format has no free value left,
    later draws are longer (an IP address becomes one of the newer kind).
    """
    names = staged(entities.select("kind", "canonical").distinct(), "pii-entities")
    todo, done = names.withColumn("attempt", F.lit(0)), None
    for _ in range(MAX_ROUNDS):
        drawn = todo.withColumn("surrogate", _surrogate(F.col("kind"), F.col("canonical"), F.col("attempt"), key))
        taken = names.select("kind", F.col("canonical").alias("surrogate"))
        if done is not None:
            taken = taken.unionByName(done.select("kind", "surrogate"))
        first = drawn.groupBy("kind", "surrogate").agg(F.min("canonical").alias("canonical"), F.min_by("attempt", "canonical").alias("attempt"))
        won = staged(first.join(taken, ["kind", "surrogate"], "left_anti").select("kind", "canonical", "surrogate"), "pii-surrogates")
        todo = staged(todo.join(won, ["kind", "canonical"], "left_anti").withColumn("attempt", F.col("attempt") + 1), "pii-left")
        done = won if done is None else done.unionByName(won)
        if not todo.limit(1).count():
            return done
    raise RuntimeError(f"{MAX_ROUNDS} draws were not enough to keep surrogates apart")


def replace_pii(docs: DataFrame, key: str = DEFAULT_KEY, count: str | None = "n_replaced") -> DataFrame:
    """All columns of `docs`, with `text` free of detected entities, and `count` long (the
    entities replaced; None: no such column).

    Null texts stay null, texts without entities (empty ones too) stay as they are, texts
    of any length are read whole. Null ids, repeated rows and other columns pass through;
    a column of `docs` that is called as `count` is overwritten. The same entity gets the
    same surrogate in every row. An empty table gives an empty result.
    """
    columns = [c for c in docs.columns if c != count]
    has = _holds_entity(F.col("text"))
    clean = docs.filter(~has).select(*columns, F.lit(0).cast("long").alias(count or "_count"))
    # only texts with entities are moved
    held = staged(docs.filter(has).select(F.struct(*columns).alias("d")).withColumn("row", F.monotonically_increasing_id()), "pii-texts")
    found = held.select("row", F.posexplode(F.regexp_extract_all("d.text", F.lit(PATTERN), F.lit(0))).alias("pos", "entity"))
    found = found.withColumn("kind", _kind(F.col("entity"))).withColumn("canonical", _canonical(F.col("kind"), F.col("entity")))
    found = staged(found, "pii-found")
    table_ = surrogate_table(found, key)
    dotted = F.when(F.col("entity").contains(". "), F.regexp_replace("surrogate", r"^(\S+) ", "$1. ")).otherwise(F.col("surrogate"))
    put = F.when(F.col("kind").isin(*POURED), _poured(F.col("entity"), F.col("surrogate"))).when(F.col("kind") == "titled", dotted).otherwise(F.col("surrogate"))
    mapped = found.join(table_, ["kind", "canonical"]).select("row", F.struct("pos", put.alias("s")).alias("x"))
    lists = mapped.groupBy("row").agg(F.transform(F.sort_array(F.collect_list("x")), lambda x: x["s"]).alias("puts"))
    gaps = F.split("d.text", PATTERN, -1)
    text = F.array_join(F.zip_with(gaps, "puts", lambda g, p: F.concat(g, F.coalesce(p, F.lit("")))), "")
    joined = held.join(lists, "row").select("d", text.alias("new"), F.size("puts").cast("long").alias("n"))
    fresh = joined.select(*[F.col("new").alias(c) if c == "text" else F.col(f"d.{c}").alias(c) for c in columns], F.col("n").alias(count or "_count"))
    out = clean.unionByName(fresh) if count else clean.select(*columns).unionByName(fresh.select(*columns))
    return out


def op2_pii_surrogates(spark: SparkSession, sf_dir: str) -> DataFrame:
    return replace_pii(table(spark, sf_dir, "documents").select("doc_id", "text"))
