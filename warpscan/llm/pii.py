"""Operator 7: surrogates for personal data, keyed and consistent, in native expressions only.

Entities: e-mail and network addresses, telephone, card and bank numbers, social security numbers, and names
after a title or that begin with a well-known given name.  A surrogate is made from a keyed digest of the entity's normal form, so the same
entity has the same surrogate everywhere.  It keeps the form: digits stay digits, letters
stay letters of their case and script, separators stay; address parts stay valid; a card number that passes the
check digit rule still does; a name keeps its title, its number of parts and its script.

Coreference of names: given and family names are entities of their own, so a person's full name, with any
title or none, and the family name alone agree wherever they stand.  In a text with a name, later mentions of its parts without a
title are replaced too.  The gender of a given name is that of the title, or of a mention with a title in the same text, or of
the well-known name; else the key decides.

Distinctness: all different entities are collected once (a grouped shuffle of entities, not texts).
An entity whose surrogate another one also got, or which is itself an entity of
the corpus, tries again with another digest, until none is left; after ``rounds`` attempts surrogates get longer, so that
even a form with few values ends.  Only entities that had
to try again are joined to the texts that hold them; all others are computed in place.

Edges: null texts stay null, empty texts have nothing; very long texts are rewritten whole; repeated rows are rewritten alike; an
empty table gives no rows; columns keep their names.
"""

from __future__ import annotations

import itertools
from dataclasses import dataclass

from pyspark.sql import Column, DataFrame, Observation, Window
from pyspark.sql import functions as F

from . import spans
from .scratch import Scratch, Shield

MALE = ["Mr", "Herr", "Monsieur", "Señor", "Sr", "Don", "Lord", "Sir", "Господин", "Κύριος"]
FEMALE = ["Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Mlle", "Señora", "Sra", "Doña", "Lady", "Госпожа", "Κυρία"]
OTHER = ["Dr", "Prof"]
#: Common given names, which begin a name without a title, by gender.
KNOWN = {
    "m": ["John", "James", "Robert", "Michael", "William", "David", "Richard", "Joseph", "Thomas", "Charles", "George", "Peter", "Paul", "Edward", "Henry", "Stephen", "Andrew", "Daniel", "Hans", "Klaus", "Jürgen", "Wolfgang", "Heinrich", "Jean", "Pierre", "Jacques", "François", "Michel", "José", "Juan", "Carlos", "Miguel", "Luis", "Иван", "Пётр", "Сергей", "Алексей", "Дмитрий", "Γιώργος", "Νίκος", "Κώστας"],
    "f": ["Mary", "Anna", "Elizabeth", "Jennifer", "Linda", "Patricia", "Barbara", "Susan", "Sarah", "Karen", "Margaret", "Emily", "Emma", "Alice", "Laura", "Julia", "Ursula", "Sabine", "Petra", "Monika", "Marie", "Isabelle", "Nathalie", "Sophie", "Camille", "María", "Carmen", "Ana", "Isabel", "Lucía", "Анна", "Мария", "Елена", "Ольга", "Наталья", "Μαρία", "Ελένη"],
}
_KNOWN = "|".join(sorted(KNOWN["m"] + KNOWN["f"], key=lambda t: (-len(t), t)))
_WORD = r"\p{Lu}[\p{Ll}'’-]+"
_TITLES = "|".join(sorted(MALE + FEMALE + OTHER, key=lambda t: (-len(t), t)))

#: Kinds in order of precedence, each with its pattern.
PATTERNS = {
    "email": r"(?<![\p{L}0-9._%+-])[\p{L}0-9._%+-]{1,64}@[\p{L}0-9-]{1,63}(?:\.[\p{L}0-9-]{1,63})*\.\p{L}{2,24}",
    "ip": r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![0-9]|\.[0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "iban": r"(?<![\p{L}0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?(?![\p{L}0-9])",
    "card": r"(?<![0-9])(?:[0-9]{4}[ -]?){3}[0-9]{1,7}(?![0-9])",
    "phone": r"(?<![0-9])(?:\+[0-9]{1,3}[ .-]?)?(?:\([0-9]{1,4}\)[ .-]?|[0-9]{2,4}[ .-])[0-9]{3,4}[ .-][0-9]{3,4}(?![0-9])",
    "name": rf"(?<!\p{{L}})(?=\p{{Lu}})(?:(?:{_TITLES})\.? {_WORD}(?: {_WORD})?|(?:{_KNOWN}) {_WORD})",
}
ENTITY = "|".join(f"(?:{p})" for p in PATTERNS.values())
#: A word that may be a part of a name; looked at only in texts with a name.
PART = rf"(?<![\p{{L}}\p{{N}}'’-]){_WORD}(?!\p{{L}})"
LINKED = f"{ENTITY}|(?:{PART})"
QUICK = rf"[@]|[0-9]{{2}}|[0-9][.][0-9]|(?=\p{{Lu}})(?:(?:{_TITLES})\.? |(?:{_KNOWN}) )\p{{Lu}}"
_TAIL = r"(?:['’]s|['’-])+$"

#: First names by script and gender, and syllables that family names are put together from.
GIVEN = {
    ("latin", "m"): ["Albert", "Bruno", "Carl", "David", "Emil", "Felix", "Georg", "Hugo", "Ivan", "Jonas", "Kurt", "Leon", "Martin", "Nico", "Oscar", "Paul"],
    ("latin", "f"): ["Alma", "Berta", "Clara", "Diana", "Elsa", "Flora", "Greta", "Helena", "Irma", "Julia", "Klara", "Laura", "Maria", "Nora", "Olga", "Paula"],
    ("cyrillic", "m"): ["Антон", "Борис", "Виктор", "Денис", "Егор", "Иван", "Кирилл", "Лев"],
    ("cyrillic", "f"): ["Анна", "Вера", "Дарья", "Елена", "Ирина", "Ксения", "Лидия", "Мария"],
    ("greek", "m"): ["Ανδρέας", "Γιώργος", "Δημήτρης", "Ηλίας", "Κώστας", "Νίκος", "Πέτρος", "Σταύρος"],
    ("greek", "f"): ["Άννα", "Βασιλική", "Δήμητρα", "Ελένη", "Ζωή", "Ιωάννα", "Μαρία", "Σοφία"],
}
ONSETS = {"latin": list("bdfgklmnprstvwz"), "cyrillic": list("бвгдзклмнпрстфх"), "greek": list("βγδζθκλμνπρστφχ")}
VOWELS = {"latin": list("aeiou"), "cyrillic": list("аеиоу"), "greek": list("αειου")}
LETTERS = {"latin": "abcdefghijklmnopqrstuvwxyz", "cyrillic": "абвгдежзиклмнопрстуфхцчшщэюя", "greek": "αβγδεζηθικλμνξοπρστυφχψω"}
SCRIPTS = {"cyrillic": r"\p{IsCyrillic}", "greek": r"\p{IsGreek}"}


@dataclass(frozen=True)
class Params:
    key: str = "a key that the owner of the corpus keeps"
    rounds: int = 30  # attempts that keep the form; later ones are longer


def kind_of(value: Column) -> Column:
    """The kind of a match; a capitalised word alone is a 'word'."""
    return spans.first_of([(value.rlike(f"^{_WORD}$"), F.lit("word")), *((value.rlike(f"^(?:{p})$"), F.lit(k)) for k, p in list(PATTERNS.items())[:-1])], F.lit("name"))


def normal(kind: Column, value: Column) -> Column:
    """What two mentions of one entity have in common."""
    return F.when(kind == "email", F.lower(value)).when(kind.isin("phone", "card", "iban"), F.regexp_replace(value, "[ .()-]", "")).otherwise(value)


def _byte(digest: Column, i: Column) -> Column:
    """Byte i (from 0, going round) of a digest in hexadecimal digits."""
    return F.conv(F.substr(digest, F.pmod(i, F.lit(64)) * 2 + 1, F.lit(2)), 16, 10).cast("int")


def _item(options, n: Column) -> Column:
    return F.element_at(F.array(*[F.lit(o) for o in options]), (F.pmod(n, F.lit(len(options))) + 1).cast("int"))


def reshaped(value: Column, digest: Column) -> Column:
    """Digits become digits, letters letters of their case and script; all else stays.

    The i-th letter or digit takes the i-th byte, so forms that differ in separators only agree.
    """
    marks = F.regexp_extract_all(value, F.lit(r"(?s)[\p{L}0-9]|[^\p{L}0-9]+"), F.lit(0))

    def letter(c: Column, n: Column) -> Column:
        low = spans.first_of([(c.rlike(f"^{cls}"), F.substr(F.lit(LETTERS[s]), F.pmod(n, F.lit(len(LETTERS[s]))) + 1, F.lit(1))) for s, cls in SCRIPTS.items()], F.substr(F.lit(LETTERS["latin"]), F.pmod(n, F.lit(26)) + 1, F.lit(1)))
        return F.when(c.rlike(r"^\p{Lu}"), F.upper(low)).otherwise(low)

    def one(c: Column, i: Column) -> Column:
        place = F.size(F.filter(F.slice(marks, F.lit(1), i), lambda x: x.rlike(r"^[\p{L}0-9]")))
        n = _byte(digest, place)
        return F.when(c.rlike("^[0-9]"), F.pmod(n, F.lit(10)).cast("string")).when(c.rlike(r"^\p{L}"), letter(c, n)).otherwise(c)

    return F.concat_ws("", F.transform(marks, one))


def _luhn(digits: Column) -> Column:
    """The sum of the check digit rule over a string of digits, from the right."""
    each = F.transform(F.split(F.reverse(digits), ""), lambda c, i: F.when(i % 2 == 1, c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0)).otherwise(c.cast("int")))
    return F.aggregate(each, F.lit(0), lambda a, x: a + F.coalesce(x, F.lit(0)))


def _card(value: Column, fresh: Column) -> Column:
    """The reshaped number, with its last digit set by the check digit rule if the number keeps it."""
    plain = F.regexp_replace(value, "[ -]", "")
    bare = F.regexp_replace(fresh, "[ -]", "")
    head = F.substr(bare, F.lit(1), F.length(bare) - 1)
    check = F.pmod(10 - F.pmod(_luhn(F.concat(head, F.lit("0"))), F.lit(10)), F.lit(10)).cast("string")
    return F.when(F.pmod(_luhn(plain), F.lit(10)) == 0, F.concat(F.substr(fresh, F.lit(1), F.length(fresh) - 1), check)).otherwise(fresh)


def _sounds(script: str, digest: Column, first: int, many: int) -> Column:
    """A capitalised word of ``many`` letters, consonants and vowels in turn, from the bytes after ``first``."""
    return F.initcap(F.concat(*[_item((ONSETS if i % 2 == 0 else VOWELS)[script], _byte(digest, F.lit(first + i))) for i in range(many)]))


def _family(script: str, value: Column, digest: Column) -> Column:
    """Of two parts if the name has a hyphen."""
    first = _sounds(script, digest, 0, 8)
    return F.when(F.contains(value, F.lit("-")), F.concat(first, F.lit("-"), _sounds(script, digest, 8, 6))).otherwise(first)


def _given(script: str, digest: Column, tries: Column, gender: str) -> Column:
    """A first name of the script and gender; after a collision with a second one, as there are few."""
    first = _item(GIVEN[script, gender], _byte(digest, F.lit(9)))
    return F.when(tries > 0, F.concat(first, F.lit("-"), _sounds(script, digest, 10, 6))).otherwise(first)


def parts_of(value: Column) -> Column:
    """title, given, family, tail, gender of a name as found; what it doesn't have is null (title and tail: empty)."""
    title = F.regexp_extract(value, rf"^(?:{_TITLES})\.? ", 0)

    def split(m: Column) -> Column:
        rest = F.substr(m["value"], F.length(m["title"]) + 1)
        return spans.let(F.struct(m["title"].alias("title"), F.regexp_extract(rest, _TAIL, 0).alias("tail"), F.split(F.regexp_replace(rest, _TAIL, ""), " ").alias("words")), parts)

    def parts(m: Column) -> Column:
        first, many = F.get(m["words"], F.lit(0)), F.size(m["words"]) > 1
        known, bare = first.isin(KNOWN["m"] + KNOWN["f"]), F.regexp_replace(m["title"], r"\.? $", "")
        # of a title alone; a well-known name comes after other mentions in the text
        gender = F.when(bare.isin(MALE), "m").when(bare.isin(FEMALE), "f")
        return F.struct(m["title"].alias("title"), F.when(many | known, first).alias("given"), F.when(many | ~known, F.element_at(m["words"], -1)).alias("family"), m["tail"].alias("tail"), gender.alias("gender"))

    return spans.let(F.struct(value.alias("value"), title.alias("title")), split)


def with_names(docs: DataFrame, key: str) -> DataFrame:
    """Adds to the documents _found as structs of value, kind and (of names) parts, and _names: given and family names with the given one's kind."""
    df = spans.with_matches(docs, ENTITY, QUICK, wider=(PATTERNS["name"], LINKED))
    df = df.withColumn("_found", F.transform("_found", lambda v: F.struct(v.alias("value"), kind_of(v).alias("kind"))))
    df = df.withColumn("_found", F.transform("_found", lambda m: m.withField("parts", F.when(m["kind"] == "name", parts_of(m["value"])))))
    df = df.withColumn("_raw", F.transform(F.filter("_found", lambda m: m["kind"] == "name"), lambda m: m["parts"]))

    def gender(n: Column) -> Column:
        told = F.get(F.filter("_raw", lambda o: (o["given"] == n["given"]) & o["gender"].isNotNull()), F.lit(0))["gender"]
        parity = F.when(F.pmod(_byte(F.sha2(F.concat_ws("|", F.lit(key), F.lit("gender"), n["given"]), 256), F.lit(0)), F.lit(2)) == 0, "m").otherwise("f")
        return F.coalesce(n["gender"], told, F.when(n["given"].isin(KNOWN["m"]), "m").when(n["given"].isin(KNOWN["f"]), "f"), parity)

    return df.withColumn("_names", F.transform("_raw", lambda n: F.struct(n["given"].alias("given"), n["family"].alias("family"), F.concat(F.lit("given_"), gender(n)).alias("kind")))).drop("_raw")


def surrogate(kind: Column, value: Column, attempt: Column, key: str, rounds: int = Params.rounds) -> Column:
    """The surrogate of one mention (of a name: of one part); null attempt counts as the first."""
    given = F.struct(kind.alias("kind"), value.alias("value"), F.coalesce(attempt, F.lit(0)).alias("tries"))

    def digests(m: Column) -> Column:
        tries, domain = m["tries"].cast("string"), F.substring_index(m["value"], "@", -1)
        digest = F.sha2(F.concat_ws("|", F.lit(key), m["kind"], normal(m["kind"], m["value"]), tries), 512)
        # a domain has a digest of its own, so addresses of one domain stay together
        part = F.sha2(F.concat_ws("|", F.lit(key), F.lit("domain"), F.lower(domain), tries), 512)
        return spans.let(F.struct(m["kind"].alias("kind"), m["value"].alias("value"), m["tries"].alias("tries"), domain.alias("domain"), digest.alias("digest"), part.alias("part")), lambda x: _made(x, rounds))

    return spans.let(given, digests)


def _made(m: Column, rounds: int) -> Column:
    kind, value, tries, domain, digest = (m[c] for c in ("kind", "value", "tries", "domain", "digest"))
    wide, more = tries >= rounds, F.conv(F.substr(digest, F.lit(100), F.lit(15)), 16, 10)
    host = F.substr(domain, F.lit(1), F.length(domain) - F.length(F.substring_index(domain, ".", -1)))
    # the last label of a domain stays
    email = F.concat(reshaped(F.substring_index(value, "@", 1), digest), F.when(wide, more).otherwise(""), F.lit("@"), reshaped(host, m["part"]), F.substring_index(domain, ".", -1))
    ip = F.concat_ws(".", *[(F.pmod(_byte(digest, F.lit(i)), F.lit(254)) + 1).cast("string") for i in range(4)])
    long_ip = F.concat_ws(":", F.lit("2001:db8"), *[F.substr(digest, F.lit(1 + 4 * i), F.lit(4)) for i in range(6)])

    def plain(fresh: Column) -> Column:
        # the country of a bank number stays
        made = F.when(kind == "card", _card(value, fresh)).when(kind == "iban", F.concat(F.substr(value, F.lit(1), F.lit(2)), F.substr(fresh, F.lit(3)))).otherwise(fresh)
        return F.when(wide, F.concat(made, more)).otherwise(made)

    def named(s: str) -> Column:
        made = F.when(kind == "family", _family(s, value, digest)).when(kind == "given_m", _given(s, digest, tries, "m")).otherwise(_given(s, digest, tries, "f"))
        return F.when(wide, F.concat(made, F.lower(_sounds(s, digest, 20, 12)))).otherwise(made)

    is_name = kind.isin("given_m", "given_f", "family")
    name = spans.first_of([(value.rlike(cls), named(s)) for s, cls in SCRIPTS.items()], named("latin"))
    return F.when(kind == "email", email).when(kind == "ip", F.when(wide, long_ip).otherwise(ip)).when(is_name, name).otherwise(spans.let(reshaped(value, digest), plain))


def retries(entities: DataFrame, p: Params, scratch: Scratch) -> DataFrame:
    """kind, normal, attempt of the entities that can't have their first surrogate.

    An attempt is settled once no smaller entity has the same surrogate and no entity of the corpus is equal to it.
    Later attempts have ever more values, so there is an end.
    """
    own = entities.select("kind", F.col("normal").alias("taken"))
    now = entities.select("kind", "normal", F.lit(0).alias("attempt"))
    for i in itertools.count():
        made = now.withColumn("made", surrogate(F.col("kind"), F.col("normal"), F.col("attempt"), p.key, p.rounds))
        made = made.withColumn("made", spans.let(F.col("made"), lambda x: normal(F.col("kind"), x)))
        first = Window.partitionBy("kind", "made").orderBy("attempt", "normal")
        ranked = made.withColumn("place", F.row_number().over(first))
        # only a surrogate that is some entity's text, or that is not the first of its kind, tries again
        clash = ranked.join(own, (ranked.kind == own.kind) & (ranked.made == own.taken), "left_semi").select("kind", "normal").withColumn("real", F.lit(True))
        ranked = ranked.join(clash, ["kind", "normal"], "left")
        again = (F.col("place") > 1) | F.coalesce("real", F.lit(False))
        seen = Observation()
        now = scratch.keep(f"tries{i}", ranked.select("kind", "normal", "attempt", again.alias("again")).observe(seen, F.count_if("again").alias("n")))
        if i:
            scratch.drop(f"tries{i - 1}")
        if not seen.get["n"]:
            return now.where("attempt > 0").select("kind", "normal", "attempt")
        now = now.select("kind", "normal", (F.col("attempt") + F.col("again").cast("int")).alias("attempt"))
    raise AssertionError


def _slots(m: Column) -> Column:
    """Kinds and values of the two surrogates that a match may need; a null value needs none."""
    own, bare = m["parts"], F.regexp_replace(m["value"], _TAIL, "")
    of = lambda given: F.get(F.filter("_names", lambda n: n["given"] == given), F.lit(0))["kind"]
    slot = lambda kind, value: F.struct(kind.alias("kind"), value.alias("value"))
    family, none = F.lit("family"), F.lit(None).cast("string")
    is_family = F.exists("_names", lambda n: F.coalesce(n["family"] == bare, F.lit(False)))
    word = F.when(is_family, slot(family, bare)).otherwise(slot(of(bare), F.when(of(bare).isNotNull(), bare)))
    return F.when(m["kind"] == "name", F.array(slot(of(own["given"]), own["given"]), slot(family, own["family"]))).when(m["kind"] == "word", F.array(word, slot(none, none))).otherwise(F.array(slot(m["kind"], m["value"]), slot(none, none)))


def _fresh(m: Column, made: Column) -> Column:
    """The text that takes a match's place, from its surrogates; null if the match stays."""
    one, two = F.get(made, F.lit(0)), F.get(made, F.lit(1))
    name = F.concat(m["parts"]["title"], F.concat_ws(" ", one, two), m["parts"]["tail"])
    return F.when(m["kind"] == "name", name).when(m["kind"] == "word", F.concat(one, F.regexp_extract(m["value"], _TAIL, 0))).otherwise(one)


def replace(docs: DataFrame, p: Params = Params()) -> DataFrame:
    """The documents with every entity replaced, and n_replaced; n_chars, where there is one, is counted again for changed texts."""
    scratch = Scratch(docs.sparkSession, "pii")
    found = with_names(docs.select("doc_id", "text"), p.key).where(F.size("_found") > 0)
    plain = F.transform(F.filter("_found", lambda m: ~m["kind"].isin("name", "word")), lambda m: F.struct(m["kind"].alias("kind"), normal(m["kind"], m["value"]).alias("normal")))
    named = F.flatten(F.transform("_names", lambda n: F.array(F.struct(n["kind"].alias("kind"), n["given"].alias("normal")), F.struct(F.lit("family").alias("kind"), n["family"].alias("normal")))))
    every = F.array_distinct(F.filter(F.concat(plain, named), lambda e: e["normal"].isNotNull()))
    found = scratch.keep("found", found.select("doc_id", F.explode(every).alias("e")).select("doc_id", "e.kind", "e.normal"))
    again = retries(scratch.keep("entities", found.groupBy("kind", "normal").agg(F.lit(1).alias("_one")).drop("_one")), p, scratch)
    own = found.join(again, ["kind", "normal"]).groupBy("doc_id", "kind", "normal").agg(F.max("attempt").alias("attempt"))
    own = own.groupBy("doc_id").agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws("|", "kind", "normal"), "attempt"))).alias("_tries")).withColumnRenamed("doc_id", "_doc")
    shield = Shield(docs, "doc_id", "text", "n_chars")
    base = shield.inside
    if again.limit(1).count():
        base = base.join(own, F.col("doc_id").eqNullSafe(F.col("_doc")), "left").drop("_doc")
    else:
        base = base.withColumn("_tries", F.lit(None).cast("map<string,int>"))
    df = with_names(base, p.key).withColumn("_slots", F.transform("_found", _slots))
    tries = lambda e: F.element_at("_tries", F.concat_ws("|", e["kind"], normal(e["kind"], e["value"])))
    made = F.transform("_slots", lambda pair: F.transform(pair, lambda e: F.when(e["value"].isNotNull(), surrogate(e["kind"], e["value"], tries(e), p.key, p.rounds))))
    df = df.withColumn("_made", made).withColumn("_fresh", F.transform("_found", lambda m, i: _fresh(m, F.get("_made", i))))
    df = df.withColumn("n_replaced", F.size(F.filter("_fresh", lambda v: v.isNotNull())))
    texts = F.transform("_found", lambda m, i: F.coalesce(F.get("_fresh", i), m["value"]))
    return shield.restore(spans.rewritten(df, F.col("n_replaced") > 0, spans.joined(texts)), "n_replaced")
