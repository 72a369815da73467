r"""Replacement of personal data by keyed surrogates, in DataFrame operations only.

Detected: e-mail addresses, phone numbers, IPv4 addresses, card numbers (13 to 19 digits of a payment scheme with a valid check digit: other long
numbers stay), social security numbers, bank account numbers,
access keys, values after words such as password or token, and person names. Names are found by context and shape: capitalised words, also
with apostrophes, hyphens and particles, after a title, after a known given name, or after a field label such as "Name:"; and wherever a
word of a name that was found recurs, capitalised, in the same text.

Surrogates are functions of a secret key, the kind and the normal form of what was found, so one entity has one
surrogate in the whole corpus, however it is written (coreference). They keep kind and format: digits stay digits,
letters keep case, alphabet and the split into vowels and consonants, separators stay; card numbers keep their first
digit and their valid check digit; mail domains move below a reserved name. Known given names become given names of
the same gender and script (a keyed rotation of the list, so different names stay different). Other given names, and
Cyrillic surnames, keep their last letter, which shows the gender; titles and particles stay.

Collision check: over the distinct entities of the corpus, a surrogate that two entities share, or that is itself an
entity of the corpus, is drawn again for all but one, until none is left. Entities of attempt 0 need no lookup
when texts are rewritten; the others, few, are joined to the texts that hold them by the text's digest.

Defined cases: a null text stays null with count 0; an empty text stays empty; repeated rows are rewritten alike;
an empty table gives an empty result; all other columns, whatever their names, are passed on as they are, but that one called as `count_col` gives way to it.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from . import _shared

MAX_ROUNDS = 40

# Titles, given names by script and gender, alphabets by script.
TITLES = ("Mr", "Mrs", "Ms", "Miss", "Dr", "Herr", "Frau", "Monsieur", "Madame", "Mme", "Señor", "Señora", "Sr", "Sra")
GIVEN = {
    "latin female": ("Anna", "Maria", "Julia", "Laura", "Sofia", "Emma", "Clara", "Elena", "Lucia", "Marie", "Claire", "Susan", "Karen", "Linda", "Sarah", "Alice"),
    "latin male": ("John", "James", "Peter", "Thomas", "Paul", "David", "Carlos", "Pierre", "Hans", "Luis", "Robert", "Michael", "Jean", "Karl", "Daniel", "George"),
    "cyrillic female": ("Анна", "Мария", "Елена", "Ольга", "Ирина", "Наталья", "Татьяна", "Светлана"),
    "cyrillic male": ("Иван", "Сергей", "Алексей", "Дмитрий", "Андрей", "Николай", "Владимир", "Павел"),
    "greek female": ("Μαρία", "Ελένη", "Κατερίνα", "Σοφία"),
    "greek male": ("Γιώργος", "Νίκος", "Δημήτρης", "Κώστας"),
}
PARTICLES = ("da", "de", "del", "della", "den", "der", "di", "dos", "du", "la", "le", "ten", "van", "von")
LABELS = ("Name", "name", "Contact", "contact", "Author", "author", "Patient", "patient", "Customer", "customer", "Client", "client", "Nombre", "Kontakt", "Nom", "Имя")
ALPHABETS = ("aeiouy", "bcdfghjklmnpqrstvwxz", "аеёиоуыэюя", "бвгджзйклмнпрстфхцчшщ", "αεηιουω", "βγδζθκλμνξπρστφχψ")

_given = "|".join(n for names in GIVEN.values() for n in names)
_word = r"\p{Lu}(?:[\p{L}\p{M}]+(?:['’-][\p{L}\p{M}]+)*|(?:['’-][\p{L}\p{M}]+)+)"
_names = rf"(?: (?:(?:{'|'.join(PARTICLES)}) ){{0,2}}{_word})"
#: kind, pattern; the first that fits names the kind of a find.
PATTERNS = (
    ("email", r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}"),
    ("ip", r"(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1?\d?\d)\.){3}(?:25[0-5]|2[0-4]\d|1?\d?\d)(?!\d|\.\d)"),
    ("phone", r"(?<![\d+])\+\d{1,3}[ .-]?(?:\(\d{1,4}\)|\d{1,4})(?:[ .-]?\d{2,4}){2,4}(?!\d)|(?<!\d)\(\d{3}\) ?\d{3}-\d{4}(?!\d)|(?<![\d-])\d{3}-\d{3}-\d{4}(?![\d-])"),
    ("ssn", r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])"),
    ("card", r"(?<![A-Za-z0-9])[2-6](?:\d{12,18}|\d{3}(?:[ -]\d{4}){3})(?![A-Za-z0-9])"),
    ("key", r"(?<![A-Za-z0-9])AKIA[A-Z0-9]{16}(?![A-Za-z0-9])"),
    ("account", r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}[A-Z0-9]{11,30}(?![A-Za-z0-9])"),
    ("secret", r"(?i:password|passwd|pwd|secret|token|api[_-]?key)\s{0,3}[=:]\s{0,3}[\"']?[A-Za-z0-9+/_-]{8,}"),
    ("name", rf"(?<![\p{{L}}])(?=\p{{Lu}})(?:(?:{'|'.join(TITLES)})\.?{_names}{{1,3}}|(?:{_given}){_names}{{1,2}}|(?<=(?:{'|'.join(LABELS)}):\s)(?!(?:{'|'.join(TITLES)})\b){_word}{_names}{{1,2}})"),
)
#: A capitalised word, which may be one of a name that was found elsewhere in the text.
MENTION = rf"(?<![\p{{L}}'’-]){_word}"
FIND = "|".join(f"(?:{p})" for _, p in PATTERNS)
#: What a text must hold for any pattern to fit: cheap, and false for most texts.
HINT = rf"[0-9@]|AKIA[A-Z]{{16}}|[=:]\s{{0,3}}[\"']?[A-Za-z0-9+/_-]{{8}}|(?<![\p{{L}}])(?:{'|'.join(TITLES)}|{_given})[. ]|(?:{'|'.join(LABELS)}):\s"


def finds(text: Column) -> Column:
    """All finds of a text, in order."""
    return F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(FIND), F.lit(0))).otherwise(F.array().cast("array<string>"))


def kind_of(find: Column) -> Column:
    """The kind of a find; "number" is one that looks like a card's but isn't, and stays."""
    out = F.when(find.contains("@"), "email")
    for kind, p in PATTERNS[1:-1]:
        valid = F.when(_luhn(F.regexp_replace(find, r"\D", "")) == 0, kind).otherwise("number") if kind == "card" else F.lit(kind)
        out = out.when(find.rlike(f"^(?:{p})$"), valid)
    return out.otherwise("name")


def _secret_head(find: Column) -> Column:
    return F.regexp_extract(find, r"^([^=:]*[=:]\s*[\"']?)", 1)


def normal(kind: Column, find: Column) -> Column:
    """The form that all spellings of an entity share."""
    return (
        F.when(kind == "email", F.lower(find))
        .when(kind.isin("phone", "card", "ssn"), F.regexp_replace(find, r"\D", ""))
        .when(kind == "secret", F.substring(find, F.length(_secret_head(find)) + 1, F.length(find)))
        .when(kind.isin("surname", "forename"), F.lower(find))
        .otherwise(find)
    )


def _pick(seed: Column, place, choices: str) -> Column:
    at = F.pmod(F.xxhash64(seed, place), F.lit(len(choices))).cast("int") + 1
    return F.substring(F.lit(choices), at, F.lit(1))


def _letters(text: Column, seed: Column, hexadecimal: Column) -> Column:
    """Each character replaced by one of its own class."""

    def one(c: Column, i: Column) -> Column:
        out = F.when(c.rlike("[0-9]"), _pick(seed, i, "0123456789"))
        out = out.when(hexadecimal & c.rlike("[a-f]"), _pick(seed, i, "abcdef"))
        for a in ALPHABETS:
            out = out.when(F.lit(a).contains(c), _pick(seed, i, a)).when(F.lit(a.upper()).contains(c), _pick(seed, i, a.upper()))
        out = out.when(c.rlike(r"[\p{IsLatin}&&\p{Ll}]"), _pick(seed, i, ALPHABETS[0]))
        return out.otherwise(c)

    return F.array_join(F.transform(F.split(text, ""), one), "")


def _luhn(digits: Column) -> Column:
    """The sum of a card number's digits, each second one from the right doubled, modulo ten."""

    def step(acc, d):
        v = F.try_to_number(d, F.lit("9")).cast("int")
        twice = F.when(v > 4, v * 2 - 9).otherwise(v * 2)
        return F.struct((acc["s"] + F.when(acc["odd"], twice).otherwise(v)).alias("s"), (~acc["odd"]).alias("odd"))

    start = F.struct(F.lit(0).alias("s"), F.lit(False).alias("odd"))
    return F.aggregate(F.split(F.reverse(digits), ""), start, step, lambda acc: acc["s"] % 10)


def seed_of(key: str, kind: Column, norm: Column, attempt: Column) -> Column:
    return F.sha2(F.concat_ws("\x01", F.lit(key), kind, norm, attempt.cast("string")), 256)


def mixed_of(norm: Column, seed: Column) -> Column:
    return _letters(norm, seed, norm.rlike("^[0-9a-f]+$"))


def drawn_of(kind: Column, norm: Column, attempt: Column, seed: Column, mixed: Column) -> Column:
    """The surrogate, in normal form, of an entity on an attempt."""
    # a short name has few surrogates of its length; later attempts may be longer
    longer = F.when(attempt >= 4, F.substring(F.translate(seed, "0123456789", "ghklmnprst"), 1, 6)).otherwise("")
    labels = F.split(F.substring_index(norm, "@", -1), r"\.")
    sub = F.concat_ws(".", F.slice(labels, F.lit(1), F.greatest(F.size(labels) - 2, F.lit(0))))
    sub = F.when(sub != "", F.concat(_letters(sub, F.sha2(seed, 256), F.lit(False)), F.lit("."))).otherwise("")
    octets = F.array_join(F.transform(F.sequence(F.lit(0), F.lit(3)), lambda i: (F.pmod(F.xxhash64(seed, i), F.lit(254)) + 1).cast("string")), ".")
    body = F.concat(F.substring(norm, 1, 1), F.substring(mixed, F.lit(2), F.length(mixed)))
    front = F.substring(body, F.lit(1), F.length(body) - 1)
    check = F.pmod(10 - _luhn(F.concat(front, F.lit("0"))), F.lit(10)).cast("string")
    ended = F.concat(F.substring(mixed, F.lit(1), F.length(mixed) - 1), F.substring(norm, -1, 1))
    return (
        F.when(kind == "email", F.concat(F.substring_index(mixed, "@", 1), longer, F.lit("@"), sub, F.lit("example."), F.element_at(labels, -1)))
        .when(kind == "ip", octets)
        .when(kind == "card", F.concat(front, check))
        .when(kind == "phone", body)
        .when(kind == "key", F.concat(F.lit("AKIA"), F.substring(mixed, F.lit(5), F.length(mixed))))
        .when(kind == "account", F.concat(F.substring(norm, 1, 2), F.substring(mixed, F.lit(3), F.length(mixed))))
        .when(kind == "surname", F.when(norm.rlike(r"\p{IsCyrillic}$"), F.concat(longer, ended)).otherwise(F.concat(mixed, longer)))
        .when(kind == "forename", F.concat(longer, ended))
        .otherwise(mixed)
    )


def _dressed(kind: Column, find: Column, drawn: Column) -> Column:
    """The drawn normal form in the format of the find."""

    def put(acc, c):
        digit = c.rlike("[0-9]")
        return F.struct(
            F.concat(acc["out"], F.when(digit, F.substring(drawn, acc["k"] + 1, F.lit(1))).otherwise(c)).alias("out"),
            F.when(digit, acc["k"] + 1).otherwise(acc["k"]).alias("k"),
        )

    digits = F.aggregate(F.split(find, ""), F.struct(F.lit("").alias("out"), F.lit(0).alias("k")), put, lambda a: a["out"])
    return (
        F.when(kind.isin("phone", "card", "ssn"), digits)
        .when(kind == "secret", F.concat(_secret_head(find), drawn))
        .when(kind.isin("surname", "forename"), F.when(find == F.upper(find), F.upper(drawn)).otherwise(_cased(find, drawn)))
        .when(kind == "email", F.concat(_cased(F.substring_index(find, "@", 1), F.substring_index(drawn, "@", 1)), F.lit("@"), F.substring_index(drawn, "@", -1)))
        .otherwise(drawn)
    )


def _cased(find: Column, drawn: Column) -> Column:
    """drawn with capitals where the find has them."""
    return F.array_join(F.transform(F.split(drawn, ""), lambda c, i: F.when(F.substring(find, i + 1, F.lit(1)).rlike(r"\p{Lu}"), F.upper(c)).otherwise(c)), "")


def _given_name(key: str, token: Column) -> Column:
    """A given name's surrogate; null for other words."""
    from hashlib import sha256

    out = {}
    for group, names in GIVEN.items():
        turn = 1 + int(sha256(f"{key}\x01{group}".encode()).hexdigest(), 16) % (len(names) - 1)
        out |= {n: names[(i + turn) % len(names)] for i, n in enumerate(names)}
    return F.try_element_at(F.create_map(*[F.lit(x) for pair in out.items() for x in pair]), token)


def _title(token: Column) -> Column:
    return F.regexp_replace(token, r"\.$", "").isin(*TITLES)


KEPT = ("title", "particle", "number")
NAMED = ("given", "forename", "surname")


def atoms(text: Column) -> Column:
    """For each find of a text, what of it is replaced: (kind, raw) of the find itself, or of each word of a name."""

    def words(find):
        parts = F.split(find, " ")
        start = F.when(_title(parts[0]), 1).otherwise(0)
        known = [n for g in GIVEN.values() for n in g]

        def kind(t, i):
            out = F.when(_title(t), "title").when(t.isin(*known), "given").when(t.isin(*PARTICLES), "particle")
            return out.when((i == start) & (i < F.size(parts) - 1), "forename").otherwise("surname")

        return F.transform(parts, lambda t, i: F.struct(kind(t, i).alias("kind"), t.alias("raw")))

    kinds = F.transform(finds(text), lambda f: F.struct(kind_of(f).alias("kind"), f.alias("raw")))
    return F.transform(kinds, lambda a: F.when(a["kind"] == "name", words(a["raw"])).otherwise(F.array(a)))


def _with(column: Column, name: str, make) -> Column:
    """Adds a field to every atom of nested arrays; one step each, so that no expression is repeated inside another."""
    return F.transform(column, lambda find: F.transform(find, lambda a: a.withField(name, make(a))))


def normals(docs: DataFrame, text_col: str) -> DataFrame:
    """(sha, kind, norm) of every atom that is replaced by a drawn surrogate; sha is the digest of its text."""
    x = F.col("x")
    rows = docs.select(F.col(text_col).alias("text")).withColumn("x", F.flatten(atoms(F.col("text")))).where(F.size("x") > 0)
    rows = rows.select(F.sha2("text", 256).alias("sha"), F.explode("x").alias("x")).where(~x["kind"].isin(*KEPT, "given"))
    return rows.select("sha", x["kind"].alias("kind"), normal(x["kind"], x["raw"]).alias("norm"))


def entities(docs: DataFrame, text_col: str = "text") -> DataFrame:
    """Distinct (kind, norm) of the corpus, combined before the shuffle."""
    return normals(docs, text_col).select("kind", "norm").distinct()


def drawn(rows: DataFrame, key: str) -> DataFrame:
    """rows (kind, norm, attempt) with their surrogates in normal form."""
    rows = rows.withColumn("seed", seed_of(key, F.col("kind"), F.col("norm"), F.col("attempt")))
    rows = rows.withColumn("mixed", mixed_of(F.col("norm"), F.col("seed")))
    made = drawn_of(F.col("kind"), F.col("norm"), F.col("attempt"), F.col("seed"), F.col("mixed"))
    return rows.select("kind", "norm", "attempt", made.alias("drawn"))


def redrawn(found: DataFrame, key: str) -> DataFrame:
    """(kind, norm, drawn) of the entities whose surrogate isn't the first one drawn.

    found: distinct (kind, norm). Every round draws again for the entities that clash; those of fewer attempts, then
    the smaller, keep theirs, so what is settled stays.
    """
    found = _shared.written(found, "entities")
    held = _shared.written(drawn(found.withColumn("attempt", F.lit(0)), key), "drawn")
    for _ in range(MAX_ROUNDS):
        first = held.groupBy("kind", "drawn").agg(F.min(F.struct("attempt", "norm")).alias("w"), F.count("*").alias("n")).where("n > 1")
        shared = held.join(first.select("kind", "drawn", F.col("w.norm").alias("winner")), ["kind", "drawn"]).where("norm <> winner").select("kind", "norm")
        real = held.join(found.select("kind", F.col("norm").alias("drawn")), ["kind", "drawn"], "left_semi").select("kind", "norm")
        losers = _shared.written(shared.union(real).distinct(), "losers")
        if not losers.take(1):
            return held.where("attempt > 0").select("kind", "norm", "drawn")
        again = held.join(losers, ["kind", "norm"], "left_semi").select("kind", "norm", (F.col("attempt") + 1).alias("attempt"))
        again = drawn(again, key)
        new = _shared.written(held.join(losers, ["kind", "norm"], "left_anti").select("kind", "norm", "attempt", "drawn").union(again), "drawn")
        _shared.dropped(held)
        held = new
    raise RuntimeError("surrogates of some kind are used up")


def replaced(docs: DataFrame, key: str, text_col: str = "text", count_col: str = "n_entities") -> DataFrame:
    """docs with surrogates in the text, and the number of finds in `count_col` (if named)."""
    columns = docs.columns
    rows = docs.toDF(*[f"c{i}" for i in range(len(columns))])
    text = F.col(f"c{columns.index(text_col)}")
    held = _shared.written(normals(docs, text_col), "normals")
    others = _shared.written(redrawn(held.select("kind", "norm").distinct(), key), "others")

    first, x = F.lit(0), F.col("x")
    rows = rows.withColumn("x", atoms(text))
    rows = rows.withColumn("x", _with(x, "norm", lambda a: normal(a["kind"], a["raw"])))
    rows = rows.withColumn("x", _with(x, "seed", lambda a: seed_of(key, a["kind"], a["norm"], first)))
    rows = rows.withColumn("x", _with(x, "mixed", lambda a: mixed_of(a["norm"], a["seed"])))
    rows = rows.withColumn("x", _with(x, "drawn", lambda a: drawn_of(a["kind"], a["norm"], first, a["seed"], a["mixed"])))
    if others.take(1):  # by the text's digest: each text with such entities gets its own map, and texts are not shuffled for a short table
        pair = F.struct(F.concat_ws(":", "kind", "norm").alias("k"), "drawn")
        maps = held.join(others, ["kind", "norm"]).distinct().groupBy("sha").agg(F.map_from_entries(F.collect_list(pair)).alias("own"))
        maps = _shared.written(maps, "maps")
        rows = rows.withColumn("sha", F.when(F.size("x") > 0, F.sha2(text, 256))).join(maps, "sha", "left")
        mine = lambda a: F.try_element_at(F.col("own"), F.concat_ws(":", a["kind"], a["norm"]))
        rows = rows.withColumn("x", _with(x, "drawn", lambda a: F.coalesce(F.when(F.col("own").isNotNull(), mine(a)), a["drawn"])))

    def put(a, raw=None):
        raw = a["raw"] if raw is None else raw
        return F.when(a["kind"].isin(*KEPT), raw).when(a["kind"] == "given", _given_name(key, a["raw"])).otherwise(_dressed(a["kind"], raw, a["drawn"]))

    # words of the names found, which may recur by themselves
    of_name = F.filter(F.flatten("x"), lambda a: a["kind"].isin(*NAMED) & (F.length(a["raw"]) > 2))
    rows = rows.withColumn("names", of_name).withColumn("spoken", F.transform("names", lambda a: F.lower(a["raw"])))

    def mention(word):
        at = F.array_position("spoken", F.lower(word))
        return F.when(at > 0, put(F.try_element_at("names", at.cast("int")), word)).otherwise(word)

    def again(gap):
        new = F.transform(F.regexp_extract_all(gap, F.lit(MENTION), F.lit(0)), mention)
        return F.array_join(F.zip_with(F.split(gap, MENTION, -1), new, lambda g, s: F.concat(g, F.coalesce(s, F.lit("")))), "")

    gaps = F.split(text, FIND, -1)
    gaps = F.when(F.size("names") > 0, F.transform(gaps, again)).otherwise(gaps)
    new = F.transform(x, lambda find: F.array_join(F.transform(find, lambda a: put(a)), " "))
    filled = F.array_join(F.zip_with(gaps, new, lambda g, s: F.concat(g, F.coalesce(s, F.lit("")))), "")
    n = F.size(F.filter(x, lambda find: find[0]["kind"] != "number"))
    done = F.when(n > 0, filled).otherwise(text)
    out = [(done if c == text_col else F.col(f"c{i}")).alias(c) for i, c in enumerate(columns) if c.lower() != count_col.lower()]
    return rows.select(*out, *([F.when(text.isNull(), 0).otherwise(n).alias(count_col)] if count_col else []))


def op1_pii_surrogates(spark, sf_dir: str) -> DataFrame:
    """Every document's text with surrogates in place of what was found, and how many finds there were."""
    docs = _shared.table(spark, sf_dir, "documents").select("doc_id", "text")
    return replaced(docs, key="bagflow-surrogates-1")
