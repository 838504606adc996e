"""PII surrogates, in DataFrame functions only: detected entities get keyed replacements of the same type and format.

One pattern finds e-mail and IP addresses, phone, card and social security numbers, access keys, assigned secrets and
names after a title. An entity's canonical form (case folded, digits only for numbers, the last ten of a phone's, as its
country code stays) and the key give its surrogate. A person's surname and first name are drawn apart, without the title,
so that Mr Smith, Mr. Smith and Mr John Smith share a surname; where a document has a titled name, its words are replaced
wherever they stand in that document as whole capitalised words. ``n_entities`` does not count these bare mentions. Not
covered: names that no title stands before in the document, parts after a hyphen or apostrophe, initials, inflected
forms and nicknames; a capitalised word behind a title and name is taken for the surname, and a name that is also a
common word is replaced there too. So the same entity reads the same everywhere: digits become digits, letters letters of the same case, hex stays hex,
card numbers keep their network digit and a valid check digit, addresses lie in reserved ranges, names keep title,
gender and script. All entities of the corpus are checked: where two would share a surrogate, or one would equal a real
entity, all but one are drawn again until none is left; only redrawn entities are joined back to the documents. Each
redraw is from a larger space, so that it ends for every number of entities: names grow by a syllable, addresses and
secrets by a character; IP addresses go to a larger reserved range, from the tenth redraw on to the IPv6 documentation
range, and numbers and keys of fixed length grow by a character from then on.

Entities are combined before the shuffle, so one address in a third of all rows is one row per task. Defined cases:
null and empty texts come back as they are with 0 entities; rows that repeat get the same surrogates.
"""
from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .base import durable

#: Titles by gender, first names by gender and script, syllables by script, patterns.
MALE_TITLES = "Mr|Sir|Herr|Monsieur|Señor|Г-н"
FEMALE_TITLES = "Mrs|Ms|Miss|Madam|Frau|Madame|Señora|Г-жа"
FIRST = {
    ("m", "latin"): ["James", "Daniel", "Oliver", "Martin", "Lucas", "Hugo", "Felix", "Diego"],
    ("f", "latin"): ["Anna", "Clara", "Sofia", "Emma", "Julia", "Laura", "Marie", "Elena"],
    ("m", "cyrillic"): ["Иван", "Пётр", "Олег", "Борис", "Антон", "Павел", "Юрий", "Роман"],
    ("f", "cyrillic"): ["Анна", "Ольга", "Елена", "Мария", "Вера", "Дарья", "Ирина", "Нина"],
}
SYLLABLES = {"latin": ["ba", "den", "for", "gal", "hin", "kel", "lor", "mar", "nes", "pol", "ras", "sen", "tor", "vel", "win", "zan"], "cyrillic": ["ба", "ден", "фор", "гал", "кин", "лов", "мар", "нес", "пол", "рас", "сен", "тор", "вел", "зан", "дим", "кор"]}
OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
PATTERNS = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+",
    "secret": r"(?i:\b(?:password|passwd|pwd|secret|token|api[_-]?key))\s*[=:]\s*[\"']?[A-Za-z0-9+/_.-]{8,}[\"']?",
    "key": r"\bAKIA[0-9A-Z]{16}\b",
    "ip": rf"(?<![\d.]){OCTET}(?:\.{OCTET}){{3}}(?![\d]|\.\d)",
    "card": r"(?<![\d])[3-6]\d{3}(?:[ -]?\d{4}){2}[ -]?\d{1,7}(?![\d])",
    "ssn": r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])",
    "phone": r"(?<![\d])(?:\+\d{1,3}[ .-]?)?(?:\(\d{3}\)|\d{3})[ .-]\d{3}[ .-]\d{4}(?!\d)",
    "person": rf"(?<!\p{{L}})(?:{MALE_TITLES}|{FEMALE_TITLES})\.? \p{{Lu}}\p{{L}}+(?: \p{{Lu}}\p{{L}}+)?",
}
ANY = "|".join(PATTERNS.values())
HINT = rf"[0-9@=:]|{MALE_TITLES}|{FEMALE_TITLES}"
SECRET_PARTS = r"^((?i:password|passwd|pwd|secret|token|api[_-]?key)\s*[=:]\s*[\"']?)([A-Za-z0-9+/_.-]{8,})([\"']?)$"


def _let(value: Column, body) -> Column:
    """``body`` of a value that is computed once, however often it is named."""
    return F.get(F.transform(F.array(value), body), F.lit(0))


def _luhn_sum(number: Column, odd: int) -> Column:
    """Sum with every second digit doubled; ``odd`` 1 starts doubling at the last digit, 0 at the one before."""
    twice = lambda x: F.when(x > 4, x * 2 - 9).otherwise(x * 2)
    digit = lambda n, c, i: F.when((n - i) % 2 == odd, twice(c.cast("int"))).otherwise(c.cast("int"))
    chars = F.filter(F.split(number, ""), lambda c: c != "")
    return _let(chars, lambda d: F.aggregate(F.transform(d, lambda c, i: digit(F.size(d), c, i)), F.lit(0), lambda a, x: a + x))


def kind_of(m: Column) -> Column:
    """Type of a match; ``plain`` for a long number whose check digit is wrong, which stays."""
    long_number = _let(F.regexp_replace(m, r"\D", ""), lambda d: F.when(F.length(d) < 13, "phone").when(_luhn_sum(d, 0) % 10 == 0, "card").otherwise("plain"))
    return (
        F.when(m.rlike(r"^(?i:password|passwd|pwd|secret|token|api[_-]?key)\s*[=:]"), "secret").when(m.contains("@"), "email").when(m.rlike(r"^AKIA"), "key")
        .when(m.rlike(r"^\d{1,3}(\.\d{1,3}){3}$"), "ip").when(m.rlike(r"^\p{L}"), "person").when(m.rlike(r"^\d{3}-\d{2}-\d{4}$"), "ssn").otherwise(long_number)
    )


def canonical(kind: Column, m: Column) -> Column:
    return (
        F.when(kind == "phone", F.right(F.regexp_replace(m, r"\D", ""), F.lit(10))).when(kind.isin("card", "ssn"), F.regexp_replace(m, r"\D", "")).when(kind == "secret", F.regexp_extract(m, SECRET_PARTS, 2))
        .when(kind == "email", F.lower(m)).when(kind == "person", F.lower(F.regexp_extract(m, r"(\p{L}+)$", 1))).otherwise(m)
    )


def first_name(m: Column) -> Column:
    """Canonical first name of a person with its title's gender; null where only a surname is given."""
    gender = F.when(F.regexp_extract(m, r"^(\S+?)\.? ", 1).isin(*FEMALE_TITLES.split("|")), "f ").otherwise("m ")
    return F.when(F.size(F.split(m, " ")) > 2, F.concat(gender, F.lower(F.regexp_extract(m, r" (\p{L}+) ", 1))))


def _draw(seed: Column, i: Column | int, n: int) -> Column:
    return F.pmod(F.xxhash64(seed, F.lit(i) if isinstance(i, int) else i), F.lit(n)).cast("int")


def _pick(chars: str, n: Column) -> Column:
    return F.substring(F.lit(chars), n + 1, F.lit(1))


def _letters(seed: Column, value: Column) -> Column:
    """Each character becomes another of its class."""

    def one(c: Column, i: Column, hexa: Column) -> Column:
        return (
            F.when(c.rlike("[0-9]"), _pick("0123456789", _draw(seed, i, 10))).when(hexa, _pick("abcdef", _draw(seed, i, 6)))
            .when(c.rlike("[a-z]"), _pick("abcdefghijklmnopqrstuvwxyz", _draw(seed, i, 26))).when(c.rlike("[A-Z]"), _pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ", _draw(seed, i, 26))).otherwise(c)
        )

    hexa = value.rlike(r"^[0-9a-f]+$") & value.rlike(r"[a-f]")
    return F.array_join(_let(hexa, lambda x: F.transform(F.split(value, ""), lambda c, i: one(c, i, x))), "")


def _tail(seed: Column, char: str, n: Column) -> Column:
    """``n`` more characters of the class of ``char``."""
    return _letters(F.concat(seed, F.lit("tail")), F.repeat(F.lit(char), n))


def _luhn(body: Column) -> Column:
    """Check digit of a number without one."""
    return F.pmod(10 - _luhn_sum(body, 1) % 10, F.lit(10)).cast("string")


def _name(seed: Column, canon: Column, attempt: Column, first: bool) -> Column:
    """A surname, or a first name behind its gender, in lower case."""
    out = F.lit(None).cast("string")
    for script in SYLLABLES:
        syllables = lambda n: F.array_join(F.transform(F.slice(F.sequence(F.lit(1), n + 1), F.lit(1), n), lambda i: F.element_at(F.array(*map(F.lit, SYLLABLES[script])), _draw(seed, i, 16) + 1)), "")  # noqa: B023,E731
        pick = lambda g: F.element_at(F.array(*map(F.lit, FIRST[g, script])), _draw(seed, 9, 8) + 1)  # noqa: B023,E731
        made = F.lower(F.concat(F.left(canon, F.lit(2)), F.when(canon.startswith("f"), pick("f")).otherwise(pick("m")), syllables(attempt))) if first else syllables(attempt + 4)
        fits = canon.rlike(r"^[mf] \p{IsCyrillic}" if first else r"^\p{IsCyrillic}") if script == "cyrillic" else F.lit(True)
        out = F.when(fits, made).otherwise(out)
    return out


def surrogate(kind: Column, canon: Column, attempt: Column, key: str) -> Column:
    """Canonical form of the replacement."""

    def email(seed: Column) -> Column:
        host = F.regexp_extract(canon, r"@(.*)$", 1)
        labels = F.regexp_replace(host, r"[^.]+\.[^.]+$", "")
        own = F.sha2(F.concat_ws("\u0001", F.lit(key), F.lit("domain"), host), 256)
        domain = _let(own, lambda d: F.concat(_letters(d, labels), F.lit("example."), F.element_at(F.array(F.lit("com"), F.lit("net"), F.lit("org")), _draw(d, 0, 3) + 1)))
        return F.concat(_letters(seed, F.regexp_extract(canon, r"^(.*)@", 1)), _tail(seed, "z", attempt), F.lit("@"), domain)

    def made(seed: Column) -> Column:
        late = F.greatest(attempt - 9, F.lit(0))
        more = _tail(seed, "0", late)
        body = F.concat(F.substring(canon, 1, 1), _letters(seed, F.substring(canon, F.lit(2), F.length(canon) - 2)), more)
        octets = [_draw(seed, i, 256).cast("string") for i in (1, 2, 3)]
        groups = [F.lower(F.hex(_draw(seed, i, 65_536))) for i in range(4, 10)]
        ip = F.when(attempt == 0, F.concat_ws(".", F.lit("10"), *octets)).when(late == 0, F.concat_ws(".", (_draw(seed, 0, 15) + 240).cast("string"), *octets)).otherwise(F.concat_ws(":", F.lit("2001:db8"), *groups))
        return (
            F.when(kind == "email", email(seed))
            .when(kind == "ip", ip)
            .when(kind == "card", _let(body, lambda b: F.concat(b, _luhn(b))))
            .when(kind == "phone", F.concat(_letters(seed, canon), more))
            .when(kind == "ssn", F.concat(F.lit("9"), _letters(seed, F.substring(canon, F.lit(2), F.lit(8))), more))
            .when(kind == "key", F.concat(F.lit("AKIA"), _letters(seed, F.substring(canon, F.lit(5), F.lit(16))), _tail(seed, "Z", late)))
            .when(kind == "person", _name(seed, canon, attempt, False)).when(kind == "first", _name(seed, canon, attempt, True)).when(kind == "secret", F.concat(_letters(seed, canon), _tail(seed, "0", attempt)))
        )

    return _let(F.sha2(F.concat_ws("\u0001", F.lit(key), kind, canon, attempt.cast("string")), 256), made)


def _cased(word: Column, made: Column) -> Column:
    """A name part as its model is written: capitals throughout, or at the start."""
    return F.when((F.length(word) > 1) & (word == F.upper(word)), F.upper(made)).otherwise(F.initcap(made))


def render(kind: Column, m: Column, made: Column) -> Column:
    """The replacement in the layout of the match: digits in place, case as given, a secret's name and quotes kept."""
    digits = F.regexp_replace(m, r"\D", "")
    made = F.when(kind == "phone", F.concat(F.left(digits, F.length(digits) - 10), made)).otherwise(made)
    placed = _let(F.aggregate(
        F.split(m, ""), F.struct(F.lit(0).alias("k"), F.lit("").alias("o")),
        lambda a, c: F.when(c.rlike(r"\d"), F.struct((a["k"] + 1).alias("k"), F.concat(a["o"], F.substring(made, a["k"] + 1, F.lit(1))).alias("o"))).otherwise(F.struct(a["k"].alias("k"), F.concat(a["o"], c).alias("o"))),
    ), lambda a: F.concat(a["o"], F.substring(made, a["k"] + 1, F.length(made))))
    cased = F.array_join(F.transform(F.split(made, ""), lambda c, i: F.when(F.substring(m, i + 1, F.lit(1)).rlike("[A-Z]"), F.upper(c)).otherwise(c)), "")
    return (
        F.when(kind.isin("phone", "card", "ssn"), placed).when(kind == "secret", F.concat(F.regexp_extract(m, SECRET_PARTS, 1), made, F.regexp_extract(m, SECRET_PARTS, 3)))
        .when((kind == "email") & (m != F.lower(m)), cased).otherwise(made)
    )


def entities(docs: DataFrame) -> DataFrame:
    """(kind, canon) of every entity of the corpus, once."""
    hits = docs.where(F.col("text").rlike(HINT)).select(F.explode(F.regexp_extract_all("text", F.lit(ANY), F.lit(0))).alias("m"))
    hits = hits.select("m", kind_of(F.col("m")).alias("kind")).where("kind <> 'plain'")
    parts = F.array(F.struct("kind", canonical(F.col("kind"), F.col("m")).alias("canon")), F.struct(F.lit("first").alias("kind"), F.when(F.col("kind") == "person", first_name(F.col("m"))).alias("canon")))
    return hits.select(F.explode(parts).alias("p")).select("p.kind", "p.canon").where("canon IS NOT NULL").distinct()


def redrawn(found: DataFrame, key: str) -> DataFrame:
    """(kind, canon, attempt) of the entities whose first surrogate collides; attempts go up until none does."""
    now = found.withColumn("attempt", F.lit(0))
    while True:
        now = durable(now.withColumn("made", surrogate(F.col("kind"), F.col("canon"), F.col("attempt"), key)), "surrogates")
        shared = now.groupBy("kind", "made").agg(F.count(F.lit(1)).alias("n"), F.min("canon").alias("first")).where("n > 1").drop("n")
        twice = now.join(shared, ["kind", "made"]).where("canon <> first").select("kind", "canon")
        real = now.join(found.select("kind", F.col("canon").alias("made")), ["kind", "made"], "left_semi").select("kind", "canon")
        again = durable(twice.union(real).distinct().withColumn("again", F.lit(1)), "collisions")
        if again.isEmpty():
            return now.where("attempt > 0").select("kind", "canon", "attempt")
        now = now.drop("made").join(again, ["kind", "canon"], "left").select("kind", "canon", (F.col("attempt") + F.coalesce("again", F.lit(0))).alias("attempt"))


def replace_entities(docs: DataFrame, key: str) -> DataFrame:
    """``docs`` with entities of ``text`` replaced, plus ``n_entities``; ``key`` is the secret that draws the surrogates."""
    given = [c for c in docs.columns if c.lower() != "n_entities"]
    found = durable(entities(docs), "entities")
    extra = durable(redrawn(found, key), "redrawn")
    matches = F.when(F.col("text").rlike(HINT), F.regexp_extract_all("text", F.lit(ANY), F.lit(0))).otherwise(F.array().cast("array<string>"))
    matches = F.transform(F.coalesce(matches, F.array().cast("array<string>")), lambda m: F.struct(m.alias("m"), kind_of(m).alias("kind")))
    matches = F.transform(matches, lambda x: F.struct(x["m"].alias("m"), x["kind"].alias("kind"), canonical(x["kind"], x["m"]).alias("canon"), F.when(x["kind"] == "person", first_name(x["m"])).alias("first")))
    rows = docs.select(F.struct(*given).alias("row"), "doc_id", "text", matches.alias("_m"))
    row = [F.coalesce(F.col("doc_id").cast("string"), F.lit("")).alias("_d"), F.xxhash64(F.lit(4), "text").alias("_t")]
    if extra.isEmpty():
        attempt = lambda kind, canon: F.lit(0)
    else:
        each = rows.where(F.size("_m") > 0).select(*row, F.explode("_m").alias("m"))
        both = F.array(F.struct("m.kind", "m.canon"), F.struct(F.lit("first").alias("kind"), F.col("m.first").alias("canon")))
        each = each.select("_d", "_t", F.explode(both).alias("p")).select("_d", "_t", "p.kind", "p.canon").join(extra, ["kind", "canon"])
        known = each.groupBy("_d", "_t").agg(F.map_from_entries(F.collect_set(F.struct(F.concat_ws("\u0001", "kind", "canon"), "attempt"))).alias("_a"))
        rows = rows.select("*", *row).join(durable(known, "redrawn-rows"), ["_d", "_t"], "left")
        attempt = lambda kind, canon: F.coalesce(F.element_at(F.col("_a"), F.concat_ws("\u0001", kind, canon)), F.lit(0))

    def part(kind: Column, canon: Column) -> Column:
        return surrogate(kind, canon, attempt(kind, canon), key)

    # Name parts of the document and their surrogates, surnames first; computed once a row.
    people = F.filter("_m", lambda x: x["kind"] == "person")
    last = F.transform(people, lambda x: F.struct(x["canon"].alias("word"), part(F.lit("person"), x["canon"]).alias("made")))
    first = F.transform(F.filter(people, lambda x: x["first"].isNotNull()), lambda x: F.struct(F.substr(x["first"], F.lit(3)).alias("word"), F.substr(part(F.lit("first"), x["first"]), F.lit(3)).alias("made")))
    rows = rows.withColumn("_n", F.when(F.exists("_m", lambda x: x["kind"] == "person"), F.array_distinct(F.concat(last, first))))

    def bare(text: Column) -> Column:
        """Whole capitalised words that are name parts, replaced."""
        known = lambda w: F.get(F.filter("_n", lambda n: n["word"] == F.lower(w)), F.lit(0))["made"]
        word = lambda w: F.when(w.rlike(r"^\p{Lu}"), F.coalesce(_let(known(w), lambda made: F.when(made.isNotNull(), _cased(w, made))), w)).otherwise(w)
        return F.array_join(F.transform(F.split(text, r"(?<=\p{L})(?!\p{L})|(?<!\p{L})(?=\p{L})", -1), word), "")

    def person(x: Column) -> Column:
        words = F.split(x["m"], " ")
        end = _cased(F.element_at(words, -1), part(F.lit("person"), x["canon"]))
        start = F.when(x["first"].isNotNull(), _cased(F.get(words, F.lit(1)), F.substr(part(F.lit("first"), x["first"]), F.lit(3))))
        return F.concat_ws(" ", F.get(words, F.lit(0)), start, end)

    def one(x: Column) -> Column:
        other = _let(part(x["kind"], x["canon"]), lambda made: render(x["kind"], x["m"], made))
        return F.when(x["kind"] == "plain", x["m"]).when(x["kind"] == "person", person(x)).otherwise(other)

    gaps = F.split("text", ANY, -1)
    gaps = F.when(F.col("_n").isNotNull(), F.transform(gaps, bare)).otherwise(gaps)
    # The last gap has no match behind it.
    put = F.array_join(F.zip_with(gaps, F.transform("_m", one), lambda g, s: F.concat(g, F.coalesce(s, F.lit("")))), "")
    text = F.when(F.exists("_m", lambda x: x["kind"] != "plain"), put).otherwise(F.col("text"))
    return rows.select(*[text.alias(c) if c.lower() == "text" else F.col("row").getField(c).alias(c) for c in given], F.size(F.filter("_m", lambda x: x["kind"] != "plain")).cast("long").alias("n_entities"))


def digest(docs: DataFrame) -> DataFrame:
    """The query's own key is public, as its results are."""
    return replace_entities(docs.select("doc_id", "text"), "public-query-key")
