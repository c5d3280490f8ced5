"""Personal data: keyed surrogates of the same type, gender, script and format, in DataFrame functions only."""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from llm.common import materialise, remove

# Patterns by kind, tried in this order at each place. A match may begin with a label, which stays.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}@[A-Za-z0-9-]{1,63}(?:\.[A-Za-z0-9-]{1,63})*\.[A-Za-z]{2,24}(?![A-Za-z0-9])",
    "secret": r"(?<![A-Za-z0-9_])(?:AKIA|ASIA)[0-9A-Z]{16}(?![0-9A-Za-z])|(?<![A-Za-z0-9_])gh[pousr]_[A-Za-z0-9]{36,}+|(?<![A-Za-z0-9_])sk-[A-Za-z0-9_-]{20,}+|(?<![A-Za-z0-9])(?i:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key)[\"']?\s{0,2}[=:]\s{0,2}[\"']?[^\s\"',;]{6,}+",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ip": r"(?<![\d.])(?:(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)\.){3}(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)(?!\d|\.\d)",
    "card": r"(?<![\d+])[3-6]\d{3}(?:[ -]?\d{4}){2}[ -]?\d{1,7}(?!\d)",
    "phone": r"(?<![\d+])\+\d{1,3}(?:[ .-]?\(\d{1,4}\))?(?:[ .-]?\d{2,4}){2,5}(?!\d)|(?<![\d+])\(\d{3}\) ?\d{3}[ .-]\d{4}(?!\d)|(?<![\d+.-])\d{3}[.-]\d{3}[.-]\d{4}(?![\d.-])",
    "ssn": r"(?<![\d-])\d{3}-\d{2}-\d{4}(?![\d-])",
    "name": r"(?<!\p{L})(?:(?:Mr|Mrs|Ms|Miss|Herr|Frau|Monsieur|Madame|Mme|Mlle|Señor|Señora|Sra|Dr|Dra|Doctor|Doktor|Prof|Professor|г-н|г-жа|господин|госпожа|κύριος|κυρία)\.? ){1,3}(?:(?:\p{Lu}[\p{L}'’-]{1,40}|\p{Lu}\.|von|van|de|der|del|di|da|la|le) ){0,3}\p{Lu}[\p{L}'’-]{1,40}",
}
PATTERN = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: Any of these must occur in a text with a match; cheap to look for.
HINT = r"[@\d]|(?i:passw|pwd|secret|token|key)|sk-|(?:AKIA|ASIA)[0-9A-Z]|gh[pousr]_|(?:Mr|Mrs|Ms|Miss|Herr|Frau|Monsieur|Madame|Mme|Mlle|Señora?|Sra|Dra?|Do[ck]tor|Prof|Professor)\.? \p{L}|[гГ]-|госп|κύρι|κυρί"
LABEL = {
    "secret": r"^(?i:password|passwd|pwd|secret|token|api[_-]?key|access[_-]?key)[\"']?\s{0,2}[=:]\s{0,2}[\"']?",
    "name": r"^(?:(?:Mr|Mrs|Ms|Miss|Herr|Frau|Monsieur|Madame|Mme|Mlle|Señor|Señora|Sra|Dr|Dra|Doctor|Doktor|Prof|Professor|г-н|г-жа|господин|госпожа|κύριος|κυρία)\.? ){1,3}",
}
FEMALE = r"(?:^| )(?:Mrs|Ms|Miss|Frau|Madame|Mme|Mlle|Señora|Sra|Dra|г-жа|госпожа|κυρία)\.? "
MALE = r"(?:^| )(?:Mr|Herr|Monsieur|Señor|г-н|господин|κύριος)\.? "
#: A word of a name that is replaced; initials and particles stay.
NAME_WORD = r"^\p{Lu}[\p{L}'’-]+$"
GIVEN = {
    ("latin", "f"): "Alice Anna Bella Clara Diana Elena Emma Flora Greta Hanna Irene Julia Laura Lucia Maria Nina Nora Olga Paula Rosa Sara Sofia Vera Zoe".split(),
    ("latin", "m"): "Adam Alan Boris Carl David Emil Erik Felix Georg Hugo Ivan Jonas Karl Leo Marco Martin Oscar Paul Peter Robert Simon Theo Victor Walter".split(),
    ("cyrillic", "f"): "Анна Вера Дарья Елена Ирина Мария Нина Ольга Софья Юлия".split(),
    ("cyrillic", "m"): "Антон Борис Виктор Иван Олег Павел Пётр Сергей Тимур Юрий".split(),
    ("greek", "f"): "Άννα Ελένη Ειρήνη Ιωάννα Κατερίνα Μαρία Σοφία Χριστίνα".split(),
    ("greek", "m"): "Ανδρέας Γιώργος Δημήτρης Κώστας Μάριος Νίκος Πέτρος Σπύρος".split(),
}
SYLLABLES = {
    "latin": ("Bar Bel Cor Dal Dor Fal Gar Hol Kal Lan Mar Nor Pal Ros Sal Tor Val Wen".split(), "a bo de fi ga ko li mo na ra so ti va ze".split(), "berg dan field kin land ler man ner rell sen ston well".split()),
    "cyrillic": ("Бел Вол Гор Дол Кол Лан Мар Нов Пал Рос Сол Тол".split(), "а бо ва ги до ко ли на ра со".split(), "ев ин ман ов ский тин".split()),
    "greek": ("Βαλ Γαλ Δελ Καρ Λαμ Μαρ Νικ Παν Ροδ Σταμ Τσακ Φιλ".split(), "α ε ι ο ου".split(), "δης κος λας νης πουλος ρας".split()),
}


def _list(values: list[str]) -> Column:
    return F.array(*[F.lit(v) for v in values])


def _stream(key: str, *parts: Column) -> Column:
    """Pseudo-random hex digits, 256 of them, from the key and the parts."""
    return F.concat(*[F.sha2(F.concat_ws("\x1f", F.lit(key), F.lit(str(i)), *parts), 256) for i in range(4)])


def _byte(stream: Column, i) -> Column:
    return F.conv(F.substring(stream, (i % 62) * 4 + 1, 4) if not isinstance(i, Column) else F.substr(stream, (i % 62) * 4 + 1, F.lit(4)), 16, 10).cast("int")


def _masked(value: Column, stream: Column) -> Column:
    """Letters to letters of the same case, digits to digits; other characters stay."""
    hexes = F.substr
    at = lambda i: F.conv(hexes(stream, (i % 62) * 4 + F.lit(1), F.lit(4)), 16, 10).cast("int")

    def one(c: Column, i: Column) -> Column:
        n = at(i)
        return F.when(c.rlike("^[0-9]$"), (n % 10).cast("string")).when(c.rlike("^[a-z]$"), F.char(n % 26 + 97)).when(c.rlike("^[A-Z]$"), F.char(n % 26 + 65)).otherwise(c)

    return F.array_join(F.transform(F.split(value, ""), one), "")


def _luhn(digits: Column) -> Column:
    """The check digit for a string of digits."""
    each = F.transform(F.reverse(F.split(digits, "")), lambda c, i: F.when(i % 2 == 0, c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0)).otherwise(c.cast("int")))
    return ((10 - F.aggregate(each, F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0))) % 10) % 10).cast("string")


def _pick(stream: Column, at: int, values: list[str]) -> Column:
    return F.element_at(_list(values), _byte(stream, at) % len(values) + 1)


def _tail(stream: Column, at: int, script: str, n: Column) -> Column:
    """``n`` syllables, from the stream's place ``at`` on."""
    middle = SYLLABLES[script][1]
    each = lambda i: F.element_at(_list(middle), _byte(stream, i + F.lit(at)) % len(middle) + 1)
    return F.when(n > 0, F.array_join(F.transform(F.sequence(F.lit(1), F.greatest(n, F.lit(1))), each), "")).otherwise("")


def _by_script(norm: Column, of) -> Column:
    return F.lower(F.when(norm.rlike(r"\p{IsCyrillic}"), of("cyrillic")).when(norm.rlike(r"\p{IsGreek}"), of("greek")).otherwise(of("latin")))


def _given(norm: Column, gender: Column, stream: Column, attempt: Column) -> Column:
    """A given name of the gender and script; after the first attempt one that is made longer, by more syllables each time."""
    ends = {"latin": "an", "cyrillic": "ан", "greek": "ας"}

    def of(script: str) -> Column:
        base = F.when(gender == "f", _pick(stream, 0, GIVEN[script, "f"])).otherwise(_pick(stream, 0, GIVEN[script, "m"]))
        end = F.when(gender == "f", ends[script][0]).otherwise(ends[script][1])
        return F.when(attempt == 0, base).otherwise(F.concat(base, _tail(stream, 2, script, F.least(attempt, F.lit(8))), end))

    return _by_script(norm, of)


def _surname(norm: Column, gender: Column, stream: Column, attempt: Column) -> Column:
    """A made surname of the script (Cyrillic ones end by gender), longer by a syllable for each attempt after the second."""

    def of(script: str) -> Column:
        start, middle, end = SYLLABLES[script]
        last = _pick(stream, 6, end)
        if script == "cyrillic":
            last = F.when(gender != "f", last).when(last == "ский", "ская").when(last == "ман", "ман").otherwise(F.concat(last, F.lit("а")))
        return F.concat(_pick(stream, 4, start), _pick(stream, 5, middle), _tail(stream, 7, script, F.least(attempt - 1, F.lit(8))), last)

    return _by_script(norm, of)


def surrogate(kind: Column, norm: Column, gender: Column, attempt: Column, key: str) -> Column:
    """The normal form of the replacement of an entity's normal form; another one for each attempt.

    From attempt WIDE on, replacements may leave the length (or, addresses, the lengths of their parts) of what they replace, so that
    formats with few values never run out.
    """
    stream = _stream(key, kind, gender, norm, attempt.cast("string"))
    wide = attempt >= WIDE
    number = lambda i: F.conv(F.substr(stream, i * 4 + F.lit(1), F.lit(4)), 16, 10).cast("int")
    octet = lambda o, i: F.when(wide, number(i) % 254 + 1).when(F.length(o) == 3, number(i) % 155 + 100).when(F.length(o) == 2, number(i) % 90 + 10).otherwise(number(i) % 9 + 1).cast("string")
    octets = F.array_join(F.transform(F.split(norm, r"\."), octet), ".")
    more = F.when(wide, F.translate(F.right(stream, F.lit(12)), "0123456789", "ghijklmnop")).otherwise("")
    email = F.concat(_masked(F.regexp_extract(norm, r"^(.*)(\.[a-z]+)$", 1), stream), F.regexp_extract(norm, r"^(.*)(\.[a-z]+)$", 2))
    email = F.concat(more, email)
    masked = _masked(norm, stream)
    card = F.concat(F.substr(norm, F.lit(1), F.lit(1)), F.substr(masked, F.lit(2), F.length(norm) - 2))
    card = F.concat(card, _luhn(card))
    n = F.length(norm)
    # The last ten digits of a phone number are area, exchange and line; 555 is given to nobody until many attempts fail.
    area = F.regexp_replace(F.substr(masked, n - 9, F.lit(3)), "^[01]", "7")
    phone = F.when((n >= 10) & ~wide, F.concat(F.substr(norm, F.lit(1), n - 10), area, F.lit("555"), F.substr(masked, n - 3, F.lit(4)))).when(n >= 10, F.concat(F.substr(norm, F.lit(1), n - 10), area, F.substr(masked, n - 6, F.lit(7)))).otherwise(F.concat(F.substr(norm, F.lit(1), F.lit(1)), F.substr(masked, F.lit(2), n)))
    phone = F.concat(phone, F.when(wide, F.translate(F.right(stream, F.lit(9)), "abcdef", "123456")).otherwise(""))
    iban = F.concat(F.substr(norm, F.lit(1), F.lit(2)), F.substr(masked, F.lit(3), n))
    kept = r"^(AKIA|ASIA|gh[pousr]_|sk-)?(.*)$"
    secret = F.concat(F.regexp_extract(norm, kept, 1), _masked(F.regexp_extract(norm, kept, 2), stream))
    secret = F.when(norm.rlike("^[0-9a-f]{8,}$"), F.substr(F.repeat(stream, F.ceil(n / 256).cast("int")), F.lit(1), n)).otherwise(F.concat(secret, more))
    return F.when(kind == "ip", octets).when(kind == "email", email).when(kind == "card", card).when(kind == "phone", phone).when(kind == "iban", iban).when(kind == "given", _given(norm, gender, stream, attempt)).when(kind == "surname", _surname(norm, gender, stream, attempt)).when(kind == "secret", secret).otherwise(masked)


def _kind(found: Column) -> Column:
    out = None
    for kind, pattern in PATTERNS.items():
        test = F.regexp_like(found, F.lit(f"^(?:{pattern})$"))
        out = F.when(test, kind) if out is None else out.when(test, kind)
    return F.coalesce(out.otherwise(None), F.lit("ssn"))


def _in_format(kind: Column, value: Column, new: Column) -> Column:
    """A replacement's normal form in the spelling of the value that it replaces."""
    chars = F.split(value, "")
    upto = lambda i: F.substr(value, F.lit(1), i + 1)
    digit = F.transform(chars, lambda c, i: F.when(c.rlike("[0-9A-Za-z]"), F.substr(new, F.length(F.regexp_replace(upto(i), "[^0-9A-Za-z]", "")), F.lit(1))).otherwise(c))
    digit = F.concat(F.array_join(digit, ""), F.substr(new, F.length(F.regexp_replace(value, "[^0-9A-Za-z]", "")) + 1, F.length(new)))
    cased = F.transform(chars, lambda c, i: F.when(c.rlike("[A-Z]"), F.upper(F.substr(new, i + 1, F.lit(1)))).otherwise(F.substr(new, i + 1, F.lit(1))))
    cased = F.concat(F.array_join(cased, ""), F.substr(new, F.length(value) + 1, F.length(new)))
    name = F.when((value == F.upper(value)) & (F.length(value) > 1), F.upper(new)).otherwise(F.initcap(new))
    return F.when(kind.isin("card", "phone", "iban", "ssn"), digit).when(kind == "email", cased).when(kind.isin("given", "surname"), name).otherwise(new)


#: Attempts from which replacements may be longer, and after which a dictionary gives up with an error.
WIDE, ATTEMPTS = 6, 40


def dictionary(entities: DataFrame, key: str, name: str = "surrogates") -> DataFrame:
    """``entities(kind, norm, gender)``, distinct, with a ``surrogate`` each: none twice in a kind, none that is a real entity.

    Given names and surnames are one kind in this. Every round gives candidates to those that have none; the least entity of
    each candidate takes it if it is free. Ever fewer are left (of n entities in a space of N about n * n / 2N), whatever
    order tasks run in. Where a kind's own format has too few values, wider ones follow; a kind whose values are all in use
    (only social security numbers have no wider form) ends in an error after ATTEMPTS rounds.
    """
    space = lambda c: F.when(c.isin("given", "surname"), "name").otherwise(c)
    left, done = entities.withColumn("attempt", F.lit(0)), None
    for _ in range(ATTEMPTS):
        offered = materialise(left.withColumn("surrogate", surrogate(F.col("kind"), F.col("norm"), F.col("gender"), F.col("attempt"), key)).withColumn("space", space(F.col("kind"))), name)
        taken = entities.select(space(F.col("kind")).alias("space"), F.col("norm").alias("surrogate"))
        taken = taken if done is None else taken.union(done.select("space", "surrogate"))
        wins = offered.groupBy("space", "surrogate").agg(F.min(F.struct("kind", "norm", "gender")).alias("w")).join(taken, ["space", "surrogate"], "left_anti").select("space", "surrogate", "w.kind", "w.norm", "w.gender")
        wins = materialise(wins, name)
        done = wins if done is None else done.unionByName(wins)
        if offered.count() == wins.count():
            return done.select("kind", "norm", "gender", "surrogate")
        left = offered.join(wins, ["kind", "norm", "gender"], "left_anti").withColumn("attempt", F.col("attempt") + 1)
    raise RuntimeError(f"no free surrogates for {left.count()} entities after {ATTEMPTS} attempts")


def _mentions(scan: DataFrame) -> DataFrame:
    """``(digest, pos, sub, last, kind, label, value, norm, gender)``: one row for each match, for each word of a matched name."""
    found = scan.where(F.size("found") > 0).groupBy("digest").agg(F.first("found").alias("found")).select("digest", F.posexplode("found").alias("pos", "match"))
    found = found.withColumn("kind", _kind(F.col("match")))
    label = F.when(F.col("kind") == "secret", F.regexp_extract("match", LABEL["secret"], 0)).when(F.col("kind") == "name", F.regexp_extract("match", LABEL["name"], 0)).otherwise("")
    found = found.withColumn("label", label).withColumn("value", F.expr("substr(match, length(label) + 1)"))
    # Numbers that fail the check digit are no cards: they stay as they are.
    card = F.regexp_replace("value", "[^0-9]", "")
    found = found.withColumn("kind", F.when((F.col("kind") == "card") & (_luhn(F.expr("substr(regexp_replace(value, '[^0-9]', ''), 1, length(regexp_replace(value, '[^0-9]', '')) - 1)")) != F.right(card, F.lit(1))), "none").otherwise(F.col("kind")))
    title = F.when(F.col("kind") != "name", "").when(F.col("label").rlike(FEMALE), "f").when(F.col("label").rlike(MALE), "m").otherwise("u")
    words = F.when(F.col("kind") == "name", F.split("value", " ")).otherwise(F.array("value"))
    each = found.withColumn("title", title).withColumn("words", words).select("digest", "pos", "kind", "label", "title", F.size("words").alias("n"), F.posexplode("words").alias("sub", "value"))
    last = F.col("sub") == F.col("n") - 1
    part = F.when(F.col("kind") != "name", F.col("kind")).when(~F.col("value").rlike(NAME_WORD), "none").when(last, "surname").otherwise("given")
    each = each.withColumn("kind", part)
    norm = F.when(F.col("kind").isin("card", "phone", "iban", "ssn"), F.regexp_replace("value", "[^0-9A-Za-z]", "")).when(F.col("kind").isin("email", "given", "surname"), F.lower("value")).otherwise(F.col("value"))
    # Only Cyrillic surnames have a gender, which shows in their ending.
    gender = F.when(F.col("kind") == "given", F.col("title")).when((F.col("kind") == "surname") & F.col("value").rlike(r"^\p{IsCyrillic}"), F.when(F.col("value").rlike("[аяАЯ]$"), "f").otherwise("m")).otherwise("")
    pre = F.when(F.col("sub") == 0, F.col("label")).otherwise(" ")
    return each.select("digest", "pos", "sub", last.alias("last"), "kind", pre.alias("label"), "value", norm.alias("norm"), gender.alias("gender"))


def replace_entities(docs: DataFrame, key: str, text_col: str = "text", count_col: str | None = None) -> DataFrame:
    """``docs`` with every entity in ``text_col`` replaced by its surrogate; optionally with the number of mentions found.

    The same entity (of any spelling of a card or phone number, any case of an address) has the same surrogate in all
    texts; different entities of a kind have different ones, none of which occurs as a real one. Labels such as ``password=`` and
    titles stay. A person is found by a title; each word of the name has its surrogate, so the full name, the surname with another
    title and, within the same text, the same words without any title keep one identity. Names that no title in their text introduces are not found.
    Null texts stay null, texts without entities stay as they are, repeated rows stay repeated; other columns are kept
    whatever their names, but for ``count_col``, which replaces one of its name. Texts are searched once, and written
    with what was found.
    """
    names = [c for c in docs.columns if c != count_col]
    text = docs[text_col]
    matches = F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(PATTERN), 0))
    scan = docs.select(F.struct(*[docs[c] for c in names]).alias("row"), F.coalesce(matches, F.array().cast("array<string>")).alias("found"))
    scan = materialise(scan.withColumn("digest", F.when(F.size("found") > 0, F.sha2(F.col("row")[text_col], 256))), "scanned")
    mentions = materialise(_mentions(scan), "mentions")
    # A title that tells no gender leaves it to the name's other mentions.
    known = mentions.where("kind = 'given' and gender <> 'u'").groupBy("norm").agg(F.min("gender").alias("told"))
    mentions_told = mentions.join(known, "norm", "left").withColumn("gender", F.when(F.col("gender") == "u", F.coalesce("told", F.lit("m"))).otherwise(F.col("gender"))).drop("told")
    mentions_told = materialise(mentions_told, "mentions")
    entities = materialise(mentions_told.where("kind <> 'none'").select("kind", "norm", "gender").distinct(), "entities")
    surrogates = materialise(dictionary(entities, key), "surrogates")
    new = F.coalesce(_in_format(F.col("kind"), F.col("value"), F.col("surrogate")), F.col("value"))
    told = mentions_told.join(surrogates, ["kind", "norm", "gender"], "left").select("digest", "pos", "sub", "last", "kind", "label", "value", new.alias("new"))
    person = F.when(F.col("kind").isin("given", "surname") & (F.length("value") > 1), F.struct(F.col("value").alias("word"), "new"))
    parts = told.groupBy("digest").agg(F.array_sort(F.collect_list(F.struct("pos", "sub", "last", "label", "new", (F.col("kind") != "none").alias("real")))).alias("parts"), F.array_sort(F.collect_set(person)).alias("people"))
    parts = materialise(parts, "replacements")
    for table in (mentions, mentions_told):
        remove(table)
    gaps = F.col("gaps")  # a column of its own: within the lambda it would be made anew for each part
    alone = lambda word: F.concat(F.lit(r"(?<![\p{L}\p{N}])\Q"), word, F.lit(r"\E(?![\p{L}\p{N}])"))
    again = lambda gap: F.aggregate("people", gap, lambda t, p: F.when(F.contains(t, p["word"]), F.regexp_replace(t, alone(p["word"]), p["new"])).otherwise(t))
    tail = lambda r: F.when(r["last"], again(F.element_at(gaps, r["pos"] + 2))).otherwise("")
    whole = F.concat(again(F.element_at(gaps, 1)), F.array_join(F.transform("parts", lambda r: F.concat(r["label"], r["new"], tail(r))), ""))
    count = F.size(F.array_distinct(F.transform(F.filter("parts", lambda r: r["real"]), lambda r: r["pos"])))
    counted = lambda n: [n.cast("long").alias(count_col)] if count_col else []
    plain = scan.where(F.size("found") == 0).select("row.*", *counted(F.lit(0)))
    split = scan.where(F.size("found") > 0).withColumn("gaps", F.split(F.col("row")[text_col], PATTERN, -1))
    changed = split.join(parts, "digest").select(*[whole.alias(c) if c == text_col else F.col("row")[c].alias(c) for c in names], *counted(count))
    return plain.union(changed)


KEY = "corpus-surrogates-1"


def query(spark, sf_dir: str) -> DataFrame:
    docs = spark.read.parquet(f"{sf_dir}/documents.parquet").select("doc_id", "text")
    return replace_entities(docs, KEY, count_col="n_entities")
