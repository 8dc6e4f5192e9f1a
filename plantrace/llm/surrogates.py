"""Personal data replaced by surrogates, with SQL functions only.

Entities are e-mail and IPv4 addresses, telephone and card numbers, access keys,
secrets that are assigned (password=..., token: ...) and names after a title.
A secret has six characters or more of any sort and goes to the closing quote, or
else to the next white space, without quotes, commas, stops and closing brackets
at its end. All its characters are replaced.
Each has a normal form: letter case, blanks and punctuation between the same
digits don't matter, so all mentions of one thing get one surrogate, written in
the format of each mention. A surrogate follows from a secret key and the normal
form by SHA-256 and keeps type and format: e-mails keep length, punctuation, top
level and share surrogate domains; telephone numbers keep country code and
layout; card numbers keep issuer digit and pass the check digit
(numbers that fail it, or that no issuer has, are no cards and stay; in a run of
numbers that is no card itself, cards and telephone numbers that begin and end at
its blanks and hyphens are looked for); names keep
title, script (Latin, Cyrillic or Greek), number of parts and the gender that the
title tells, first and last names being replaced each on its own.

Surrogates of one format are a keyed permutation of that format's values, so
distinct things stay distinct however many there are (names and unusual characters
have no such space: see attempts()). No surrogate is a thing that the corpus has, as
far as the format has other values: the normal forms of the whole corpus are compared
with their surrogates, and what meets takes a later attempt. The table of attempts
beyond the first, nearly always empty, is joined by digest of the text, not broadcast;
only texts travel that a bitmap of digests takes for affected.

Null texts stay null; texts without entities stay as they are. Columns may have any
names; `count` replaces one of that name.
"""

from __future__ import annotations

import itertools

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from plantrace.llm.common import drop_stored, hidden, stored, table
from plantrace.llm.substrings import may_have

MALE = ["Mr", "Herr", "Monsieur", "Señor", "Sr", "Господин", "Κύριος"]
FEMALE = ["Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Señora", "Sra", "Госпожа", "Κυρία"]
SECRETS = r"(?i:password|passwd|pwd|secret|token|api[_-]?key)"
VALUE = r"""(?:"(?:\\.|[^"\\\r\n]){6,}+(?=")|'(?:\\.|[^'\\\r\n]){6,}+(?=')|["']?[^\s"']\S{4,}[^\s"'.,;)\]}>])"""
# First digits and lengths of card numbers
ISSUERS = r"^(?:4\d{12}(?:\d{3}){0,2}|5[1-5]\d{14}|2[2-7]\d{14}|3[47]\d{13}|6(?:011|5\d\d|2\d\d)\d{12,15})$"
BYTE = r"(?:25[0-5]|2[0-4]\d|1?\d?\d)"
PHONE = r"(?<![\p{L}\p{N}+.])(?:\+\d{1,3}[ .-]?)?(?:\(\d{2,4}\)|\d{2,4})[ .-]\d{3,4}[ .-]?\d{3,4}(?!\p{N})"
PATTERN = "|".join([
    r"(?<![\p{L}\p{N}._%+-])[\p{L}\p{N}._%+-]{1,64}+@(?:[\p{L}\p{N}-]{1,63}\.){1,8}\p{L}{2,24}(?![\p{L}\p{N}])",
    rf"(?<![\p{{L}}\p{{N}}.])(?:{BYTE}\.){{3}}{BYTE}(?!\.?\d)",
    r"(?<![\p{L}\p{N}])(?=\d(?:[ -]?\d){12}\d*+(?![\p{L}\p{N}]))\d++(?:[ -]\d++(?![\p{L}\p{N}]))*+",
    PHONE,
    r"(?<![\p{L}\p{N}])AKIA[0-9A-Z]{16}(?![\p{L}\p{N}])",
    rf"(?<![\p{{L}}\p{{N}}]){SECRETS} ?[=:] ?{VALUE}",
    rf"(?<!\p{{L}})(?:{'|'.join(MALE + FEMALE)})\.? \p{{Lu}}\p{{L}}{{1,30}}+(?:[ -]\p{{Lu}}\p{{L}}{{1,30}}+)?",
])
# by script: beginnings, middles and ends of last names; ends of male and female first names
SYLLABLES = {
    "Latin": ("bal cor dan fel gar hol jan kel lor mar nor pel ral sol tam ver wil zan bren stor", "a e i o u an el in or ur ard end ist ol", "ber dor fort gel ham ler man ner son ton vek wald", "bert dric fred gus mir nolf rick sten tor win", "bella dora fina gunde lina mira nella rina sa wina"),
    "Cyrillic": ("бал вер гор дан зор кал лем мар нор пет рад сев тар фед чер яр", "а е и о ан ен ин ол ор ур", "бин вец дов ков лев мин нов ров син цев", "бор вит гор дан лав мил мир рад слав тан", "бела вета дана лана лина мила нина рина слава тана"),
    "Greek": ("αλ βαρ γαλ δαν ζαν καλ λαμ μαν ναρ παλ ραν σαρ ταν φιλ", "α ε ι ο αν εν ιν ολ ορ", "δης κος λης νος πας ρος σης της", "βιος δωρος κρατης λαος μαχος νικος σθενης φιλος", "βια δωρα κλεια λαια μαχη νικη σθενεια φιλη"),
}


def let(value: Column, f) -> Column:
    """f of a value that is computed once: plans stay small and rows cheap."""
    return F.element_at(F.transform(F.array(value), f), 1)


def pick(choices: Column, number: Column) -> Column:
    """The element of an array with that number, modulo its size."""
    return F.element_at(choices, (F.pmod(number, F.size(choices)) + 1).cast("int"))


def entities(text: Column) -> Column:
    """All entities and runs of numbers in the text; texts without what every entity has are told by cheaper tests."""
    may = text.rlike("[0-9@=:]") | text.contains("AKIA")
    for title in MALE + FEMALE:
        may = may | text.contains(f"{title} ") | text.contains(f"{title}. ")
    return F.when(may, F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0))).otherwise(F.array().cast("array<string>"))


def kind(e: Column) -> Column:
    def of(digits):
        return (
            F.when(e.rlike(rf"^{SECRETS} ?[=:]"), "secret")
            .when(e.contains("@"), "email")
            .when(e.rlike(r"^AKIA[0-9A-Z]{16}$"), "key")
            .when(e.rlike(r"^\p{L}"), "name")
            .when(e.rlike(r"^\d+\.\d+\.\d+\.\d+$"), "ip")
            .when(e.rlike(r"^[+(]") | (F.length(digits) < 13), "phone")
            .when(passes(digits), "card")
            .otherwise("number")
        )

    return let(F.regexp_replace(e, r"\D", ""), of)


def passes(digits: Column) -> Column:
    """Whether an issuer has such numbers and the last digit is the check digit of those before it."""
    return digits.rlike(ISSUERS) & (F.substr(digits, F.length(digits), F.lit(1)) == check_digit(F.substr(digits, F.lit(1), F.length(digits) - 1)))


def broken(e: Column) -> Column:
    """A run of numbers in pieces: every second one is a card or a telephone number within it."""
    mark = "\u0001"

    def of(units):  # the numbers, each with the blank or hyphen before it
        run = lambda i, n: F.array_join(F.slice(units, i, n), "")
        # usual layouts first: unbroken, 4-4-4-4, 4-4-4-4-3, 4-6-5
        sizes = F.array(*[F.lit(n) for n in (1, 4, 5, 3, 2, *range(6, 20))])
        fits = lambda i: F.get(F.filter(sizes, lambda n: (i + n - 1 <= F.size(units)) & passes(F.regexp_replace(run(i, n), r"\D", ""))), F.lit(0))
        found = F.filter(F.transform(F.sequence(F.lit(1), F.size(units)), lambda i: F.struct(i.alias("i"), fits(i).alias("n"))), lambda x: x.n.isNotNull())
        begun = F.struct(F.lit(1).alias("at"), F.lit("").alias("out"))

        def add(done, x):
            marked = F.regexp_replace(run(x.i, x.n), r"^([ -]?)(.+)$", f"$1{mark}$2{mark}")
            return F.when(x.i < done.at, done).otherwise(F.struct((x.i + x.n).alias("at"), F.concat(done.out, run(done.at, x.i - done.at), marked).alias("out")))

        return F.aggregate(found, begun, add, lambda done: F.concat(done.out, run(done.at, F.size(units))))

    def phones(pieces):
        return F.array_join(F.transform(pieces, lambda x, i: F.when(i % 2 == 0, F.regexp_replace(x, PHONE, f"{mark}$0{mark}")).otherwise(x)), mark)

    cards = let(F.regexp_extract_all(e, F.lit(r"[ -]?\d+"), F.lit(0)), of)
    return F.split(let(F.split(cards, mark, -1), phones), mark, -1)


def single(found: Column) -> Column:
    """Entities, with those in runs of numbers instead of the runs."""
    inner = lambda e: F.filter(broken(e), lambda x, i: i % 2 == 1)
    return F.flatten(F.transform(found, lambda e: F.when(kind(e) == "number", inner(e)).otherwise(F.array(e))))


def names(e: Column) -> Column:
    """The parts of a name without its title."""
    return F.split(F.regexp_replace(e, r"^\p{L}+\.? ", ""), "[ -]")


def parts(e: Column) -> Column:
    """(kind, normal form) of what an entity mentions: two for a first and a last name, none for a mere number."""
    part = lambda k, n: F.struct(k.alias("kind"), n.alias("norm"))
    one = lambda k, n: F.array(part(k, n))

    def named(words):
        first = F.when(e.rlike(rf"^(?:{'|'.join(MALE)})\.? "), "male").otherwise("female")
        return F.concat(F.when(F.size(words) > 1, one(first, F.lower(words[0]))).otherwise(F.array().cast("array<struct<kind:string,norm:string>>")), one(F.lit("surname"), F.lower(F.element_at(words, -1))))

    def numbered(k):
        code = F.regexp_extract(e, r"^\+\d{1,3}(?=[ .(-])|^\+\d", 0)
        return let(code, lambda c: one(k, F.concat(c, F.lit("|"), F.regexp_replace(F.substr(e, F.length(c) + 1, F.length(e)), r"\D", ""))))

    def of(k):
        plain = F.when(k == "email", F.lower(e)).when(k == "secret", F.regexp_replace(e, r"^[^=:]*[=:] ?[\"']?", "")).when(k == "card", F.regexp_replace(e, r"\D", "")).otherwise(e)
        return (
            F.when(k == "number", F.array().cast("array<struct<kind:string,norm:string>>"))
            .when(k == "name", let(names(e), named))
            .when(k == "phone", numbered(k))
            .otherwise(one(k, plain))
        )

    return let(kind(e), of)


MARKS = "!#$%&*+-/:=?@^_~"
BASE32 = "ABCDEFGHIJKLMNOPQRSTUVWXYZ234567"
OCTETS = "".join(map(chr, range(256)))


def alphabet(c: Column, k: Column, hexadecimal: Column) -> Column:
    """The characters that may stand for c in a thing of kind k: those of its sort, of all marks in
    secrets, of access keys' own, or of all 256 where a character is a byte of an address."""
    return (
        F.when(k == "ip", OCTETS)
        .when(k == "key", BASE32)
        .when(hexadecimal & c.rlike("[0-9a-f]"), "0123456789abcdef")
        .when(c.rlike("[0-9]"), "0123456789")
        .when(c.rlike("[a-z]"), "abcdefghijklmnopqrstuvwxyz")
        .when(c.rlike("[A-Z]"), "ABCDEFGHIJKLMNOPQRSTUVWXYZ")
        .when(c.rlike(r"\p{IsCyrillic}"), "абвгдежзиклмнопрстуфхцчшэюя")
        .when(c.rlike(r"\p{IsGreek}"), "αβγδεζηθικλμνξοπρστυφχψω")
        .when(c.rlike(r"\p{L}"), "àáâäèéêëìíîïñòóôöùúûü")
        .when(k == "secret", MARKS)
        .otherwise(c)
    )


ROUNDS = 4


def permuted(s: Column, seed: Column, k: Column) -> Column:
    """A keyed permutation of the strings with the same sorts of characters at the same
    places: an alternating Feistel network, in which every second character moves on
    in its alphabet by a digest of all the others. Strings whose characters are all in
    their alphabets stay distinct. Other characters first become some of the alphabet."""

    def network(chars, alphabets):
        own = lambda i: F.get(alphabets, i)
        placed = lambda number, i: F.substr(own(i), (F.pmod(number, F.length(own(i))) + 1).cast("int"), F.lit(1))

        def one_round(now, r):
            others = F.array_join(F.filter(now, lambda c, i: i % 2 != r % 2), "")
            moved = lambda digest: F.transform(now, lambda c, i: F.when(i % 2 == r % 2, placed(F.xxhash64(digest, i) + F.instr(own(i), c), i)).otherwise(c))
            return let(F.sha2(F.concat_ws("\0", seed, r.cast("string"), others), 256), moved)

        usual = F.transform(chars, lambda c, i: F.when(F.instr(own(i), c) > 0, c).otherwise(placed(F.xxhash64(seed, s, i), i)))
        return F.array_join(F.aggregate(F.sequence(F.lit(0), F.lit(ROUNDS - 1)), usual, one_round), "")

    sorts = lambda hexadecimal: lambda chars: let(F.transform(chars, lambda c: alphabet(c, k, hexadecimal)), lambda alphabets: network(chars, alphabets))
    return let((k == "secret") & s.rlike("^[0-9a-f]{16,}$"), lambda hexadecimal: let(characters(s), sorts(hexadecimal)))


def characters(s: Column) -> Column:
    return F.regexp_extract_all(s, F.lit("(?s)."), F.lit(0))


def check_digit(body: Column) -> Column:
    """The digit that makes body + digit pass the mod 10 check of card numbers."""
    n = F.length(body)

    def add(total, i):
        d = F.substr(body, n - i + 1, F.lit(1)).cast("int")
        d = F.when(i % 2 == 1, F.when(d > 4, d * 2 - 9).otherwise(d * 2)).otherwise(d)
        return total + d

    return ((10 - F.aggregate(F.sequence(F.lit(1), n), F.lit(0), add) % 10) % 10).cast("string")


def pool(norm: Column, which: int) -> Column:
    """The syllables of one sort, of the script of norm."""
    of = {s: F.split(F.lit(x[which]), " ") for s, x in SYLLABLES.items()}
    return F.when(norm.rlike(r"\p{IsCyrillic}"), of["Cyrillic"]).when(norm.rlike(r"\p{IsGreek}"), of["Greek"]).otherwise(of["Latin"])


TRIES = 8  # after so many attempts a thing with a place of its own keeps its first surrogate


def body(k: Column, norm: Column) -> Column:
    """What of a normal form gets permuted; a byte of an address is a character."""
    return (
        F.when(k == "email", F.substring_index(norm, "@", 1))
        .when(k == "phone", F.substring_index(norm, "|", -1))
        .when(k == "card", F.substr(norm, F.lit(2), F.length(norm) - 2))
        .when(k == "key", F.substr(norm, F.lit(5), F.lit(16)))
        .when(k == "ip", F.array_join(F.transform(F.split(norm, r"\."), lambda x: F.char(x.cast("int"))), ""))
        .otherwise(norm)
    )


def may_meet(k: Column, norm: Column) -> Column:
    """Whether two normal forms of kind k may have one surrogate: names, and what has unusual characters."""
    host = F.when(k == "email", F.regexp_extract(norm, r"@(.*)\.", 1)).otherwise("")
    odd = lambda chars: F.exists(chars, lambda c: F.instr(alphabet(c, k, F.lit(False)), c) == 0)
    return k.isin("male", "female", "surname") | odd(characters(F.concat(body(k, norm), host)))


def surrogate(k: Column, norm: Column, attempt: Column, key: str) -> Column:
    """The normal form of the surrogate of (kind, normal form)."""
    hashed = lambda *of: F.sha2(F.concat_ws("\0", F.lit(key), *of), 256)
    again = attempt.cast("string")

    def name(seed):
        n = lambda *i: F.xxhash64(seed, *i)

        def of(begin, middle):
            end = F.when(k == "male", pool(norm, 3)).when(k == "female", pool(norm, 4)).otherwise(pool(norm, 2))
            longer = F.transform(F.sequence(F.lit(1), F.least(attempt, F.lit(TRIES))), lambda i: F.concat(pick(begin, n(F.lit(4), i)), pick(middle, n(F.lit(5), i))))
            grown = F.when(attempt > 0, F.array_join(longer, "")).otherwise("")  # longer names after a collision
            return F.concat(pick(begin, n(F.lit(1))), pick(middle, n(F.lit(2))), grown, pick(end, n(F.lit(3))))

        return let(pool(norm, 0), lambda begin: let(pool(norm, 1), lambda middle: of(begin, middle)))

    def formed(new):
        # what may meet, and still does, gets longer
        more = F.when((attempt > TRIES) & may_meet(k, norm), F.substr(F.translate(hashed(k, norm, again), "0123456789", "ghijklmnop"), F.lit(1), F.least(attempt, F.lit(32)))).otherwise("")
        host = F.regexp_extract(norm, r"@(.*)\.", 1)
        domain = F.concat(permuted(host, hashed(F.lit("domain")), k), F.lit("."), F.substring_index(norm, ".", -1))
        return (
            F.when(k == "email", F.concat(new, more, F.lit("@"), domain))
            .when(k == "secret", F.concat(new, more))
            .when(k == "phone", F.concat(F.substring_index(norm, "|", 1), F.lit("|"), new))
            .when(k == "key", F.concat(F.lit("AKIA"), new))
            .when(k == "ip", F.array_join(F.transform(characters(new), lambda c: F.ascii(c).cast("string")), "."))
            .otherwise(let(F.concat(F.substr(norm, F.lit(1), F.lit(1)), new), lambda digits: F.concat(digits, check_digit(digits))))
        )

    of_domain = F.when(k == "email", F.substring_index(norm, "@", -1)).otherwise("")
    return F.when(k.isin("male", "female", "surname"), let(hashed(k, norm, again), name)).otherwise(let(let(hashed(k, of_domain, again), lambda seed: permuted(body(k, norm), seed, k)), formed))


def written(e: Column, new: Column) -> Column:
    """Surrogates (an array of normal forms) in the format of the entity e."""
    s = F.get(new, F.lit(0))
    place = F.sequence(F.lit(1), F.length(e))
    at = lambda x, i: F.substr(x, i, F.lit(1))
    like = F.array_join(F.transform(place, lambda i: F.when(at(e, i).rlike(r"\p{Lu}"), F.upper(at(s, i))).otherwise(at(s, i))), "")
    before = lambda i: F.length(F.regexp_replace(F.substr(e, F.lit(1), i), r"\D", ""))
    numbers = let(F.regexp_replace(s, r"\D", ""), lambda digits: F.array_join(F.transform(place, lambda i: F.when(at(e, i).rlike(r"\d"), at(digits, before(i))).otherwise(at(e, i))), ""))

    def name(title):
        between = F.regexp_extract(F.substr(e, F.length(title) + 1, F.length(e)), "[ -]", 0)
        return F.concat(title, F.initcap(s), F.when(F.size(new) > 1, F.concat(between, F.initcap(new[1]))).otherwise(""))

    def of(k):
        return (
            F.when(k == "number", e)
            .when(k == "email", like)
            .when(k.isin("phone", "card"), numbers)
            .when(k == "secret", F.concat(F.substr(e, F.lit(1), F.length(e) - F.length(s)), s))
            .when(k == "name", let(F.regexp_extract(e, r"^\p{L}+\.? ", 0), name))
            .otherwise(s)
        )

    return let(kind(e), of)


def attempts(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """(kind, norm, attempt) where the first attempt collides, over the whole corpus.

    First surrogates of things with a format of their own are distinct as they are; they take
    another attempt only where the surrogate is a thing that the corpus has. After TRIES of these
    the format's values are nearly all taken: what is left goes back to its first surrogate,
    which no other thing has, though the corpus has it as a value. Others (names, unusual
    characters) get longer with each attempt, so that rounds soon end."""
    found = docs.select(F.explode(single(entities(F.col(text)))).alias("e")).distinct().select(F.explode(parts(F.col("e"))).alias("p")).select("p.*").distinct()
    now = stored(found.withColumns({"attempt": F.lit(0), "loose": may_meet(F.col("kind"), F.col("norm")), "settled": F.lit(False)}))
    for k in itertools.count(1):
        tried = stored(now.withColumn("s", surrogate(F.col("kind"), F.col("norm"), F.col("attempt"), key)))
        # of those with one surrogate the first has it, unless it is a real thing's; who keeps a first surrogate for good comes first
        claim = F.struct(~F.col("settled"), "attempt", "loose", "norm")
        claimed = tried.groupBy("kind", "s").agg(F.min(claim).alias("first"), F.count("*").alias("n")).where("n > 1").select("kind", "s", F.col("first.norm").alias("first"))
        losers = tried.join(claimed, ["kind", "s"]).where("norm <> first and not settled").select("kind", "norm")
        real = now.select("kind", F.col("norm").alias("s"))
        losers = stored(losers.union(tried.where("not settled").join(real, ["kind", "s"]).select("kind", "norm")).distinct().withColumn("again", F.lit(1)))
        drop_stored(tried)
        if losers.isEmpty():
            drop_stored(losers)
            return now.where("attempt > 0").select("kind", "norm", "attempt")
        last = (F.lit(k) >= TRIES) & ~F.col("loose") & F.col("again").isNotNull()
        attempt = F.when(last, 0).otherwise(F.col("attempt") + F.coalesce("again", F.lit(0)))
        after = stored(now.join(losers, ["kind", "norm"], "left").select("kind", "norm", attempt.alias("attempt"), "loose", (F.col("settled") | last).alias("settled")))
        drop_stored(now)
        drop_stored(losers)
        now = after


def replace(docs: DataFrame, key: str, text: str = "text", count: str | None = None) -> DataFrame:
    """docs with the entities of `text` replaced; with `count`, a column of that name has their number."""
    docs, plain = hidden(docs)
    name, text = text, plain[text]
    later = attempts(docs, key, text)
    join = lambda k, n: F.concat_ws("\0", k, n)
    if later.isEmpty():
        out, attempt = docs, lambda p: F.lit(0)
    else:
        digest = F.sha2(F.col(text), 256)
        where = docs.select(digest.alias("doc"), F.explode(single(entities(F.col(text)))).alias("e")).distinct()
        where = where.select("doc", F.explode(parts(F.col("e"))).alias("p")).select("doc", "p.*").distinct().join(later, ["kind", "norm"])
        maps = stored(where.groupBy("doc").agg(F.map_from_entries(F.collect_list(F.struct(join(F.col("kind"), F.col("norm")), "attempt"))).alias("_attempts")))
        told = may_have(docs.withColumn("_doc", digest), maps)
        far = told.where("_may").join(maps, F.col("_doc") == F.col("doc"), "left")
        near = told.where("not _may").withColumn("_attempts", F.lit(None).cast(maps.schema["_attempts"].dataType))
        out = far.select(*docs.columns, "_attempts").unionByName(near.select(*docs.columns, "_attempts"))
        attempt = lambda p: F.coalesce(F.try_element_at(F.col("_attempts"), join(p.kind, p.norm)), F.lit(0))
    out = out.withColumn("_found", entities(F.col(text)))
    swap = lambda e: let(F.transform(parts(e), lambda p: surrogate(p.kind, p.norm, attempt(p), key)), lambda s: written(e, s))
    # a run of numbers in pieces, of which every second is a thing; another entity is the one thing itself
    things = lambda e: F.when(kind(e) == "number", broken(e)).otherwise(F.array(F.lit(""), e))
    new = F.transform("_found", lambda e: F.array_join(F.transform(things(e), lambda x, i: F.when(i % 2 == 1, swap(x)).otherwise(x)), ""))
    pieces = F.split(F.col(text), PATTERN, -1)
    whole = F.array_join(F.zip_with(pieces, F.concat(new, F.array(F.lit(""))), lambda a, b: F.concat(a, b)), "")
    out = out.withColumn(text, F.when(F.size("_found") > 0, whole).otherwise(F.col(text)))
    added = [F.size(single(F.col("_found"))).cast("long").alias(count)] if count else []
    return out.select(*[F.col(v).alias(c) for c, v in plain.items() if c != count or c == name], *added)


KEY, KEY_CONF = "a corpus has its own secret here", "spark.plantrace.surrogates.key"


def own_key(spark: SparkSession) -> str:
    """The session's secret; without one (tests, trials) a constant that is none."""
    return spark.conf.get(KEY_CONF, KEY)


def op10(spark: SparkSession, sf_dir: str) -> DataFrame:
    return replace(table(spark, sf_dir, "documents").select("doc_id", "text"), own_key(spark), count="n_entities")
