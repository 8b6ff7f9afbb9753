"""Personal data: detected entities get keyed surrogates of the same type, script, gender and format.

Main path: DataFrame functions only. An entity's surrogate depends on the key and its value alone, so it is the
same wherever the entity stands; the table of distinct entities is checked for collisions and the few that
collide draw again. A person is the name without its title, and a surname has one surrogate, alone or after any
given name. Numbers in the form of a card are cards only if their Luhn sum is right; dates, lists of years,
addresses with an octet over 255 and numbers of under seven digits are no entities.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import Window as W
from pyspark.sql import functions as F

from .common import cut

OCTET = "(?:25[0-5]|2[0-4][0-9]|[01]?[0-9]{1,2})"
DAY = "(?:0?[1-9]|[12][0-9]|3[01])"
YEAR = "(?:1[0-9]|20)[0-9]{2}"
#: What has the form of a phone number: a date, a list of years, four dotted numbers.
NO_PHONE = rf"{YEAR}[.-]{DAY}[.-]{DAY}(?![0-9])|{DAY}[.-]{DAY}[.-]{YEAR}(?![0-9])|{YEAR}(?:[ .-]{YEAR})+(?![ .-]?[0-9])|(?:[0-9]{{1,3}}\.){{3}}[0-9]{{1,3}}(?!\.?[0-9])"
#: Fixed patterns by type, tried in this order at each place. Lookbehinds and possessive runs keep them linear.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)*\.[A-Za-z]{2,}",
    "secret": r"(?<![A-Za-z0-9_-])(?:[0-9a-f]{32,128}|[0-9A-F]{32,128}|AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk-[A-Za-z0-9]{20,64}|xox[abprs]-[A-Za-z0-9-]{10,72})(?![A-Za-z0-9_-])",
    "credential": r"(?<=(?i:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key)\s{0,2}[=:]\s{0,2}[\"']?)(?=[A-Za-z+/_-]{0,40}[0-9])[A-Za-z0-9+/_-]{6,128}",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "card": r"(?<![0-9A-Za-z])(?!97[89][0-9]{10}(?![0-9]))(?:[0-9]{13,19}|[0-9]{4}(?:[ -][0-9]{4}){2}[ -][0-9]{1,7}|[0-9]{4}[ -][0-9]{6}[ -][0-9]{5})(?![0-9A-Za-z])",
    "ipv4": rf"(?<![0-9.])(?:{OCTET}\.){{3}}{OCTET}(?!\.?[0-9])",
    "ssn": r"(?<![0-9A-Za-z-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9A-Za-z-])",
    "phone": rf"(?<![0-9A-Za-z+])(?<![0-9][.-])(?:\+[0-9]{{8,15}}|\+[0-9]{{1,3}}(?:[ .()/-]{{1,2}}[0-9]{{2,8}}){{1,5}}|(?!{NO_PHONE})(?=(?:[ .()-]{{0,2}}[0-9]){{7}})(?:1[ .-])?(?:\([0-9]{{3}}\) ?[0-9]{{3}}[ .-][0-9]{{4}}|(?:\([0-9]{{2,4}}\)[ .-]?)?[0-9]{{2,4}}(?:[ .-][0-9]{{2,4}}){{2,4}}))(?![0-9A-Za-z])",
    "name_m": r"(?<![\p{L}])(?:Mr|Mister|Herr|Monsieur|Señor|Sr|господин|г-н)\.? \p{Lu}[\p{L}'-]*+(?: \p{Lu}[\p{L}'-]*+)?",
    "name_f": r"(?<![\p{L}])(?:Mrs|Ms|Miss|Frau|Madame|Mme|Mlle|Señora|Sra|госпожа|г-жа)\.? \p{Lu}[\p{L}'-]*+(?: \p{Lu}[\p{L}'-]*+)?",
}
ANY = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: A text without these has no entity.
HINT = r"[0-9]{2}|[0-9][.][0-9]|@|Mr|Ms|Mrs|Miss|Mister|Herr|Frau|Monsieur|Madame|Mme|Mlle|Señor|Sr|госп|г-н|г-жа|[0-9a-fA-F]{32}|AKIA|gh[pousr]_|sk-|xox|(?i:password|passwd|pwd|secret|token|key)\s{0,2}[=:]"
#: Given names by gender and syllables of surnames, by script.
GIVEN = {
    ("m", "latin"): "Adam Boris Carl David Emil Felix Georg Henri Ivan Jakob Karl Louis Martin Noel Oscar Paul Quentin Robert Simon Thomas".split(),
    ("f", "latin"): "Anna Bella Clara Diana Emma Flora Greta Helen Irene Julia Karin Laura Maria Nora Olga Paula Rosa Sofia Tina Vera".split(),
    ("m", "cyrillic"): "Алексей Борис Виктор Глеб Денис Егор Захар Иван Кирилл Леонид Максим Никита Олег Павел Роман Сергей".split(),
    ("f", "cyrillic"): "Анна Белла Вера Галина Дарья Елена Жанна Зоя Ирина Клара Лариса Мария Нина Ольга Раиса Софья".split(),
}
SYLLABLES = {"latin": "ba ce di fo gu ha je ki lo mu na pe ri so tu va we xi yo za bra cle dro fri gle pra ste tro".split(), "cyrillic": "ба ве ги до ду жа зе ки ло му на пе ри со ту фа хо ца ше щу".split()}
ROUNDS = 30


def kind(value: Column) -> Column:
    """The type of a value; one known by its place alone is a secret."""
    out = F.lit("secret")
    for name, p in reversed([x for x in PATTERNS.items() if x[0] != "credential"]):
        out = F.when(value.rlike(f"^(?:{p})$"), name).otherwise(out)
    return out


def _draw(seed: Column, i: Column | int) -> Column:
    """A number from 0 to 65535, the i-th of a keyed stream: from the hex digits of ``seed`` (a SHA-512), reused over long values."""
    at = (i * 4) % 125 + 1
    return F.conv(F.substring(seed, at, 4) if isinstance(i, int) else F.substr(seed, at, F.lit(4)), 16, 10).cast("int")


def _shift(value: Column, seed: Column, hexes: bool) -> Column:
    """Each digit and letter moved within its own alphabet; other characters stay."""
    alphabets = ["0123456789", "abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ"]
    if hexes:
        alphabets = ["0123456789abcdef"]

    def moved(c, i):
        out = c
        for a in alphabets:
            at = F.instr(F.lit(a), c)
            out = F.when((at > 0) & (F.length(c) == 1), F.substr(F.lit(a), (at - 1 + _draw(seed, i)) % len(a) + 1, F.lit(1))).otherwise(out)
        return out

    return F.array_join(F.transform(F.filter(F.split(value, ""), lambda c: c != ""), moved), "")


def _luhn(digits: Column) -> Column:
    """Luhn sum of an array of digit strings, modulo 10; 0 for a valid number."""
    n = F.size(digits)
    return F.aggregate(F.transform(digits, lambda d, i: F.when((n - i) % 2 == 1, d.cast("int")).otherwise(F.when(d.cast("int") > 4, 2 * d.cast("int") - 9).otherwise(2 * d.cast("int")))), F.lit(0), lambda a, x: a + x) % 10


def _digits(value: Column) -> Column:
    return F.filter(F.split(F.regexp_replace(value, "[^0-9]", ""), ""), lambda c: c != "")


def _mod97(compact: Column) -> Column:
    """The number of a string of digits and capitals (A as 10), modulo 97."""
    step = lambda a, c: F.when(F.ascii(c) < 58, a * 10 + F.ascii(c) - 48).otherwise(a * 100 + F.ascii(c) - 55) % 97
    return F.aggregate(F.filter(F.split(compact, ""), lambda c: c != ""), F.lit(0), step)


def _iban(value: Column, moved: Column) -> Column:
    """Country kept; the check digits fit the moved account if those of ``value`` fit theirs."""
    def bare(v):
        return F.regexp_replace(v, " ", "")

    head, tail = F.substring(value, 1, 2), F.expr("substring(moved, 5)")
    check = F.lpad((98 - _mod97(F.concat(bare(tail), head, F.lit("00")))).cast("string"), 2, "0")
    good = _mod97(F.concat(F.expr("substring(replace(value, ' ', ''), 5)"), F.substring(value, 1, 4))) == 1
    return F.concat(head, F.when(good, check).otherwise(F.substring(moved, 3, 2)), tail)


def _by_script(value: Column, make) -> Column:
    return F.when(value.rlike(r"\p{IsCyrillic}"), make("cyrillic")).otherwise(make("latin"))


def _more(attempt: Column) -> Column:
    """Parts that a name has beyond the usual: one more every third attempt, so that its forms never run out."""
    return F.floor(attempt / 3).cast("int")


def _surname(value: Column, seed: Column, attempt: Column) -> Column:
    def by(script: str) -> Column:
        s = F.array(*map(F.lit, SYLLABLES[script]))
        return F.initcap(F.array_join(F.transform(F.sequence(F.lit(0), 3 + _more(attempt)), lambda i: F.element_at(s, _draw(seed, i) % len(SYLLABLES[script]) + 1)), ""))

    return _by_script(value, by)


def _person(value: Column, seed: Column, attempt: Column, family: Column, gender: str) -> Column:
    """A given name of the same gender and script, and ``family``, the surrogate of the surname."""
    def by(script: str) -> Column:
        g = F.array(*map(F.lit, GIVEN[gender, script]))
        return F.array_join(F.transform(F.sequence(F.lit(0), _draw(seed, 11) % 2 + _more(attempt)), lambda i: F.element_at(g, _draw(seed, i) % len(GIVEN[gender, script]) + 1)), "-")

    return F.concat_ws(" ", _by_script(value, by), family)


def surrogates(entities: DataFrame, key: str) -> DataFrame:
    """entities(kind, value, attempt, family) -> also ``surrogate``. Valid cards and IBANs stay valid, octets stay in 1..254."""
    value, k, attempt = F.col("value"), F.col("kind"), F.col("attempt")
    e = entities.withColumn("seed", F.sha2(F.concat_ws("|", F.lit(key), k, value, F.col("attempt").cast("string")), 512))
    seed = F.col("seed")
    local, domain = F.substring_index(value, "@", 1), F.substring_index(value, "@", -1)
    top = F.substring_index(domain, ".", -1)
    host = F.expr("substring(substring_index(value, '@', -1), 1, length(substring_index(value, '@', -1)) - length(substring_index(value, '.', -1)) - 1)")
    domain_seed = F.sha2(F.concat(F.lit(key + "|domain|"), domain), 512)
    email = F.concat(_shift(local, seed, False), F.lit("@"), _shift(host, domain_seed, False), F.lit("."), top)
    e = e.withColumn("moved", _shift(value, seed, False))
    d = _digits(F.col("moved"))
    # the last digit that makes the sum 0
    fixed = F.concat(F.expr("substring(moved, 1, length(moved) - 1)"), ((F.element_at(d, -1).cast("int") + 10 - _luhn(d)) % 10).cast("string"))
    card = F.when(_luhn(_digits(value)) == 0, fixed).otherwise(F.col("moved"))
    ip = F.concat_ws(".", *[(_draw(seed, i) % 254 + 1).cast("string") for i in range(4)])
    hexes = value.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$")
    secret = F.when(hexes & value.rlike("^[0-9a-f]+$"), _shift(value, seed, True)).when(hexes, F.upper(_shift(F.lower(value), seed, True))).when(value.rlike("^(?:AKIA|gh[pousr]_|sk-|xox)"), F.concat(F.expr("substring(value, 1, 4)"), F.expr("substring(moved, 5)"))).otherwise(F.col("moved"))
    out = (F.when(k == "email", email).when(k == "ipv4", ip).when(k == "card", card).when(k == "secret", secret).when(k == "iban", _iban(value, F.col("moved"))).when(k == "surname", _surname(value, seed, attempt))
           .when(k == "name_m", _person(value, seed, attempt, F.col("family"), "m")).when(k == "name_f", _person(value, seed, attempt, F.col("family"), "f")).otherwise(F.col("moved")))
    return e.select("kind", "value", "attempt", "family", out.alias("surrogate"))


PERSONS = ("name_m", "name_f")
SURNAME = "substring_index(value, ' ', -1)"


def entities(found: DataFrame) -> DataFrame:
    """found(value) -> (value, kind, title, core): a person's core is the name without title, of kind surname if it is
    one word. What only has the form of a card is left out."""
    e = found.select("value", kind(F.col("value")).alias("kind")).where((F.col("kind") != "card") | (_luhn(_digits(F.col("value"))) == 0))
    person = F.col("kind").isin(*PERSONS)
    e = e.select("value", "kind", F.when(person, F.regexp_extract("value", r"^(\S+ )", 1)).otherwise("").alias("title"))
    e = e.withColumn("core", F.expr("substring(value, length(title) + 1)"))
    return e.withColumn("kind", F.when(person & ~F.contains("core", F.lit(" ")), "surname").otherwise(F.col("kind")))


def _settle(todo: DataFrame, real: DataFrame, done: DataFrame | None, key: str, rounds: int) -> DataFrame:
    """todo(kind, value, family) -> ``done`` and (kind, value, surrogate) of all of it, drawn again until none collides."""
    todo = todo.withColumn("attempt", F.lit(0))
    for _ in range(rounds):
        drawn = cut(surrogates(todo, key))
        taken = F.row_number().over(W.partitionBy("surrogate").orderBy("value", "kind")) > 1
        marked = drawn.withColumn("clash", taken).join(real.select(F.col("value").alias("surrogate"), F.lit(True).alias("real")), "surrogate", "left")
        if done is not None:
            marked = marked.join(done.select("surrogate", F.lit(True).alias("used")), "surrogate", "left")
        else:
            marked = marked.withColumn("used", F.lit(None).cast("boolean"))
        marked = cut(marked.withColumn("again", F.col("clash") | F.col("real").isNotNull() | F.col("used").isNotNull()))
        fine = marked.where(~F.col("again")).select("kind", "value", "surrogate")
        done = fine if done is None else done.unionByName(fine)
        todo = marked.where("again").select("kind", "value", "family", (F.col("attempt") + 1).alias("attempt"))
        if not todo.limit(1).count():
            return done
    raise ValueError(f"entities still collide after {rounds} draws")


def surrogate_table(values: DataFrame, key: str, rounds: int = ROUNDS) -> DataFrame:
    """values(value, kind) distinct -> (value, kind, surrogate): no two entities share a surrogate, none is some value itself.

    ``kind`` may be missing and is then that of the value's form. Surnames are settled first, those of full names
    (of kind name_m or name_f, without title) among them; full names then draw given names to their surname's
    surrogate. Values that collide draw again with the next attempt; the least value of a collision keeps its
    surrogate. Raises if values still collide after ``rounds`` (the type's format has too few forms for so many
    values).
    """
    if "kind" not in values.columns:
        values = values.select("value", kind(F.col("value")).alias("kind"))
    full = values.where(F.col("kind").isin(*PERSONS))
    surnames = full.select(F.lit("surname").alias("kind"), F.expr(SURNAME).alias("value"))
    plain = values.where(~F.col("kind").isin(*PERSONS)).select("kind", "value").unionByName(surnames).distinct()
    real = cut(values.select("value").unionByName(surnames.select("value")).distinct())
    done = _settle(plain.withColumn("family", F.lit(None).cast("string")), real, None, key, rounds)
    if not full.limit(1).count():
        return done
    families = done.where("kind = 'surname'").select(F.col("value").alias("surname"), F.col("surrogate").alias("family"))
    todo = full.withColumn("surname", F.expr(SURNAME)).join(families, "surname").select("kind", "value", "family")
    return _settle(todo, real, done, key, rounds)


def pseudonymise(docs: DataFrame, key: str, id_col: str = "doc_id", text: str = "text") -> DataFrame:
    """``docs`` with all entities of ``text`` replaced, and n_entities.

    All else of a text, titles of names too, stays byte for byte; texts without entities, empty and null texts are
    unchanged. Equal entities have equal surrogates in all documents, different ones different surrogates. A man and
    a woman of one given name and surname are two entities; people known by one surname alone are one. Texts keep their rows;
    repeated rows get the same result. A column named n_entities is replaced.
    """
    keep = [c for c in docs.columns if c != "n_entities"]
    body = F.coalesce(F.col(text), F.lit(""))
    marked = docs.select(F.xxhash64(F.col(text), F.length(text)).alias("__key"), F.col(id_col).alias("__id"), body.alias("t")).where(F.col("t").rlike(HINT))
    found = cut(marked.select("__key", "__id", F.regexp_extract_all("t", F.lit(ANY), F.lit(0)).alias("m")).where(F.size("m") > 0))
    known = cut(entities(found.select(F.explode("m").alias("value")).distinct()))
    table = surrogate_table(known.select("kind", F.col("core").alias("value")).distinct(), key).withColumnRenamed("value", "core")
    table = cut(known.join(table, ["kind", "core"]).select("value", F.concat("title", "surrogate").alias("surrogate")))
    places = found.dropDuplicates(["__key", "__id"]).select("__key", "__id", F.posexplode("m").alias("pos", "value")).join(table, "value", "left")
    lists = places.groupBy("__key", "__id").agg(F.array_sort(F.collect_list(F.struct("pos", F.coalesce("surrogate", "value").alias("surrogate")))).alias("__new"), F.count("surrogate").alias("__n"))
    joined = docs.select(*keep, F.xxhash64(F.col(text), F.length(text)).alias("__k")).join(
        lists, F.col(id_col).eqNullSafe(F.col("__id")) & (F.col("__k") == F.col("__key")), "left")
    pieces = F.split(F.col(text), ANY)
    woven = F.array_join(F.zip_with(pieces, F.col("__new"), lambda p, s: F.concat(p, F.coalesce(s["surrogate"], F.lit("")))), "")
    return joined.select(*[F.when(F.col("__new").isNotNull(), woven).otherwise(F.col(text)).alias(c) if c == text else F.col(c) for c in keep],
                         F.coalesce("__n", F.lit(0)).cast("long").alias("n_entities"))
