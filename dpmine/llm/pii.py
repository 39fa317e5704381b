"""Surrogates for personal data, with DataFrame functions only.

Mentions are found by one regular expression, cut out, and replaced by keyed
surrogates. A mention is first brought to the entity that it names: a mail address in
lower case, a phone, card or account number without its punctuation, a titled name as its
family name and, within that family, its given names. A hash of (key, type, entity,
attempt) drives the choice, so all spellings of an entity have the same surrogate all
over the corpus (coreference: "Mrs Jane Smith" and "Mrs Smith" keep one family name,
a phone number keeps its digits in any notation) and nobody without the key can go back.
The surrogate is then written in the mention's own form: letters for letters of the
same script and case, digits for digits, punctuation kept; card and account numbers
keep valid check digits, phone numbers their country, addresses stay addresses, a given name
is of the gender that the title tells and of its script. Surrogate mail domains lie below
example.org.

Distinctness: all distinct entities and their surrogates are held against each other;
where two entities of a type share a surrogate, or a surrogate is itself an entity of
the corpus, all but the least entity try again with the next attempt number,
until none is left. Names get longer with each attempt, so rounds end however many
there are; a form whose space is used up is an error after ``MOST_ATTEMPTS`` rounds. Only
entities that needed more than one attempt (few, by the size of the surrogates' spaces)
have to reach the rewriting pass: as a literal map if at most ``most_literal``, else by a
join on the texts that hold one.

Not found: names without a title, names in scripts other than Latin and Cyrillic.

Defined results: a null text stays null; texts without entities stay as they are;
equal rows are rewritten alike; null ids don't matter; an empty table gives no rows;
other columns are kept, whatever their names.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from .common import spare, written

MOST_LITERAL, MOST_ATTEMPTS = 2_000, 200
_SEP = "\x1f"
_OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
# fixed values: titles by gender and script
TITLES = {
    ("f", "latin"): ["Mrs", "Ms", "Miss", "Madam", "Frau", "Madame", "Mme", "Señora", "Sra"],
    ("m", "latin"): ["Mr", "Sir", "Herr", "Monsieur", "Señor", "Sr"],
    ("f", "cyrillic"): ["госпожа", "г-жа"],
    ("m", "cyrillic"): ["господин", "г-н"],
    ("n", "latin"): ["Dr", "Prof"],
}
# fixed values: given names by gender and script
GIVEN = {
    ("f", "latin"): ["Anna", "Clara", "Diana", "Elena", "Greta", "Helena", "Irene", "Julia", "Laura", "Maria", "Nora", "Paula", "Rosa", "Silvia", "Teresa", "Vera"],
    ("m", "latin"): ["Adrian", "Bruno", "Carlos", "David", "Emil", "Felix", "Hugo", "Ivan", "Jonas", "Leo", "Martin", "Nico", "Oscar", "Paul", "Simon", "Victor"],
    ("f", "cyrillic"): ["Анна", "Вера", "Дарья", "Елена", "Ирина", "Мария", "Нина", "Ольга"],
    ("m", "cyrillic"): ["Антон", "Борис", "Виктор", "Иван", "Леонид", "Николай", "Олег", "Павел"],
    ("n", "latin"): ["Alex", "Chris", "Jordan", "Kim", "Morgan", "Robin", "Sam", "Taylor"],
}
# fixed values: syllables of made-up family names
SYLLABLES = {"latin": ["ba", "del", "far", "gon", "hol", "kem", "lin", "mar", "nes", "or", "pel", "ras", "sor", "tan", "vel", "win"], "cyrillic": ["ба", "вел", "гор", "дан", "зор", "кин", "лар", "мир", "нов", "ор", "пол", "рус", "сов", "тал", "фед", "чер"]}

_TITLE = "|".join(t for names in TITLES.values() for t in names)
_CAPITALISED = r"\p{Lu}[\p{L}'-]++"
PATTERNS = {
    "email": r"[A-Za-z0-9_][\w.+%-]*+@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "key": r"AKIA[0-9A-Z]{16}(?![A-Za-z0-9])",
    "assigned": r"(?<=[\"'=: ])(?<=(?i:password|passwd|secret|token|api_key|apikey)[ ]{0,1}[=:][ ]{0,1}[\"']{0,1})[A-Za-z0-9+/_-]{8,}+",
    "hex": r"(?=[A-Fa-f]{0,31}\d)[0-9A-Fa-f]{32,128}+(?![A-Za-z0-9])",
    "ip": rf"(?<!\.){_OCTET}(?:\.{_OCTET}){{3}}(?!\d|\.\d)",
    "ip6": r"(?:[0-9A-Fa-f]{1,4}:){7}[0-9A-Fa-f]{1,4}(?![\w:])|(?=[A-Fa-f:]{0,39}\d)(?:[0-9A-Fa-f]{1,4}:){1,6}(?::[0-9A-Fa-f]{1,4}){1,5}(?![\w:])",
    "phone": r"(?<!\+)\+\d{1,3}[ .-]?(?:\(\d{1,4}\)[ .-]?)?\d{2,4}(?:[ .-]?\d{2,4}){1,3}(?!\d)|\(\d{3}\) ?\d{3}[ .-]\d{4}(?!\d)",
    "plain phone": r"(?<![+(])\d{3}[.-]\d{3}[ .-]\d{4}(?!\d)",
    "card": r"(?<!\.)\d{4}(?:[ -]?\d{4}){3}(?:[ -]?\d{1,3})?(?!\d)",
    "national_id": r"(?<!-)\d{3}-\d{2}-\d{4}(?![\d-])",
    "iban": r"[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "name": rf"(?<![\p{{L}}-])(?:{_TITLE})\.? {_CAPITALISED}(?: {_CAPITALISED}){{0,2}}",
}
_any = lambda *kinds: "|".join(f"(?:{PATTERNS[k]})" for k in kinds)
#: Nothing starts within a word; by the first character only what can start there is tried, longer or more telling kinds first.
ENTITY = (
    r"(?<![A-Za-z0-9_])(?:"
    rf"(?=[A-Za-zг_])(?:{_any('email', 'key', 'assigned')}|(?=[A-Fa-f])(?:{_any('hex', 'ip6')})|(?=[A-Z])(?:{PATTERNS['iban']})|(?=[MSHFDPг])(?:{PATTERNS['name']}))"
    rf"|(?=\d)(?:{_any('email', 'assigned', 'hex', 'ip6', 'ip', 'plain phone', 'card', 'national_id')})"
    rf"|(?=[+(])(?:{PATTERNS['phone']})|(?<=[\"'=: ])(?=[+/-])(?:{PATTERNS['assigned']}))"
)
_DIGIT_HINT, _ASSIGNED_HINT = r"[0-9@]", r"(?i:password|passwd|secret|token|api_?key) ?[=:]"
_TITLE_HINT = r"[MSHFDPг](?:rs?|s|iss|adame?|me|onsieur|ir|ra?|eñora?|err|rau|r|rof|-жа|-н|оспожа|осподин)\.? \p{Lu}"


def hinted(text: Column) -> Column:
    """Whether a text has what any entity has: a digit, an @, an assignment, or a title before a capital. Cheap, and true for every text with an entity."""
    assigned = (F.contains(text, F.lit("=")) | F.contains(text, F.lit(":"))) & text.rlike(_ASSIGNED_HINT)
    return text.rlike(_DIGIT_HINT) | assigned | text.rlike(_TITLE_HINT)


def let(value: Column, body) -> Column:
    """body(value) with value evaluated once."""
    return F.get(F.transform(F.array(value), body), 0)


def kind(e: Column) -> Column:
    """The type of an entity that ENTITY found."""
    out = F.when(F.contains(e, F.lit("@")), "email").when(e.rlike(rf"^(?:{_TITLE})\.? "), "name").when(e.rlike(rf"^{_OCTET}(?:\.{_OCTET}){{3}}$"), "ip")
    out = out.when(e.rlike(r"^[0-9A-Fa-f]{1,4}(?::[0-9A-Fa-f]{0,4}){2,7}$"), "ip6").when(e.rlike(r"^\d{3}-\d{2}-\d{4}$"), "national_id").when(e.rlike(r"^\d{4}(?:[ -]?\d{4}){3}(?:[ -]?\d{1,3})?$"), "card").when(e.rlike(r"^[+(]|^\d{3}[.-]\d{3}[ .-]\d{4}$"), "phone")
    return out.when(e.rlike(r"^[0-9A-Fa-f]{32,128}$"), "secret").when(e.rlike(r"^[A-Z]{2}\d{2}(?: ?[A-Z0-9]{4}){3,7}"), "iban").otherwise("secret")


def _digest(key: str, e: Column, salt: Column, attempt: Column) -> Column:
    return F.sha2(F.concat_ws("\x1f", F.lit(key), salt, attempt.cast("string"), e), 256)


def _number(digest: Column, at: Column | int, width: int = 4) -> Column:
    """A number from hexadecimal digits of the digest; at counts from 0 and wraps."""
    start = F.pmod(F.lit(at) if isinstance(at, int) else at, F.lit(64 - width)) + 1
    return F.conv(F.substring(digest, start, F.lit(width)), 16, 10).cast("long")


def _pick(letters: str, n: Column) -> Column:
    return F.substring(F.lit(letters), F.pmod(n, F.lit(len(letters))) + 1, F.lit(1))


def _same_form(e: Column, digest: Column) -> Column:
    """Each letter and digit replaced by another of its kind, the rest kept."""

    def all_of(x: Column) -> Column:
        stream, pure_hex = x["stream"], x["hex"]

        def one(c: Column, i: Column) -> Column:
            n = F.conv(F.substring(stream, F.pmod(i * 2, F.lit(256)) + 1, F.lit(2)), 16, 10).cast("int")
            out = F.when(c.between("0", "9"), _pick("0123456789", n)).when(pure_hex & c.between("a", "f"), _pick("abcdef", n)).when(c.between("a", "z"), _pick("abcdefghijklmnopqrstuvwxyz", n))
            out = out.when(pure_hex & c.between("A", "F"), _pick("ABCDEF", n)).when(c.between("A", "Z"), _pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ", n)).when(c.between("а", "я"), _pick("абвгдежзиклмнопрстуфхцчшэюя", n)).when(c.between("А", "Я"), _pick("АБВГДЕЖЗИКЛМНОПРСТУФХЦЧШЭЮЯ", n))
            return out.when((F.lower(c) == c) & (F.upper(c) != c), _pick("abcdefghijklmnopqrstuvwxyz", n)).when(F.lower(c) != c, _pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ", n)).otherwise(c)

        return F.array_join(F.transform(F.split(e, ""), one), "")

    stream = F.concat(digest, *[F.sha2(F.concat(digest, F.lit(str(k))), 256) for k in range(3)])
    return let(F.struct(stream.alias("stream"), e.rlike("^(?:[0-9a-f]+|[0-9A-Fa-f]{32,128})$").alias("hex")), all_of)


def _check_sum(digits: Column) -> Column:
    """Luhn's sum of a digit string."""
    return F.aggregate(
        F.transform(F.reverse(F.split(digits, "")), lambda c, i: F.when(i % 2 == 0, c.cast("int")).otherwise(F.floor(c.cast("int") * 2 / 10) + c.cast("int") * 2 % 10).cast("int")),
        F.lit(0), lambda a, x: a + x,
    )


def _with_check(e: Column, made: Column) -> Column:
    """Digits ``made`` with the last one changed so that the sum is valid where that of e is."""
    body = F.substring(made, F.lit(1), F.length(made) - 1)
    check = F.pmod(F.lit(10) - F.pmod(_check_sum(F.concat(body, F.lit("0"))), F.lit(10)), F.lit(10)).cast("string")
    return F.when(F.pmod(_check_sum(e), F.lit(10)) == 0, F.concat(body, check)).otherwise(made)


def _mod97(account: Column) -> Column:
    """Remainder that an account number's check digits make 1: its first four characters go last, letters count from 10."""
    moved = F.concat(F.substring(account, F.lit(5), F.length(account)), F.substring(account, 1, 4))
    step = lambda a, c: F.when(c.between("0", "9"), F.pmod(a * 10 + c.cast("int"), F.lit(97))).otherwise(F.pmod(a * 100 + F.ascii(c) - 55, F.lit(97)))
    return F.aggregate(F.filter(F.split(moved, ""), lambda c: c != ""), F.lit(0), step)


def _account(e: Column, made: Column) -> Column:
    """made under e's country, with valid check digits where e's are."""
    body = F.concat(F.substring(e, 1, 2), F.lit("00"), F.substring(made, F.lit(5), F.length(made)))
    valid = F.concat(F.substring(e, 1, 2), F.lpad((F.lit(98) - _mod97(body)).cast("string"), 2, "0"), F.substring(made, F.lit(5), F.length(made)))
    return F.when(_mod97(e) == 1, valid).otherwise(F.concat(F.substring(e, 1, 2), F.substring(made, F.lit(3), F.length(made))))


# fixed values: calling codes of two digits; 1 and 7 have one digit, all others three
_TWO_DIGITS = "2[07]|3[0-469]|4[013-9]|5[1-8]|6[0-6]|8[1246]|9[0-58]"


def _syllables(digest: Column, script: str, n: Column) -> Column:
    names = F.array(*[F.lit(s) for s in SYLLABLES[script]])
    return F.initcap(F.array_join(F.transform(F.sequence(F.lit(0), n - 1), lambda k: F.get(names, F.pmod(_number(digest, 8 + 4 * k), F.lit(16)).cast("int"))), ""))


def _pick_name(digest: Column, gender: Column, script: Column, at: int) -> Column:
    def one(g: tuple[str, str]) -> Column:
        return F.get(F.array(*[F.lit(s) for s in GIVEN[g]]), F.pmod(_number(digest, at), F.lit(len(GIVEN[g]))).cast("int"))

    return reduce(lambda c, g: c.when((gender == g[0]) & (script == g[1]), one(g)), GIVEN, F.when(F.lit(False), F.lit("")))


def _of_title(title: Column, what: int) -> Column:
    """Gender (0) or script (1) that a title tells."""
    return reduce(lambda c, g: c.when(title.isin(TITLES[g]), F.lit(g[what])), TITLES, F.when(F.lit(False), F.lit("")))


def _name_parts(e: Column) -> Column:
    title = F.regexp_extract(e, rf"^((?:{_TITLE})\.? )", 1)
    words = F.split(F.substring(e, F.length(title) + 1, F.length(e)), " ")
    bare = F.regexp_replace(title, r"\.? $", "")
    return F.struct(title.alias("title"), words.alias("words"), _of_title(bare, 0).alias("gender"), _of_title(bare, 1).alias("script"))


def units(e: Column, k: Column) -> Column:
    """The entities behind a mention, each as text: its type, what else sets it apart, and its normal form."""

    def of_name(n: Column) -> Column:
        surname, given = F.lower(F.element_at(n["words"], -1)), F.lower(F.array_join(F.slice(n["words"], 1, F.size(n["words"]) - 1), " "))
        family = F.concat_ws(_SEP, F.lit("family"), n["script"], surname)
        first = F.concat_ws(_SEP, F.lit("given"), n["script"], surname, n["gender"], F.size(n["words"]).cast("string"), given)
        return F.when(F.size(n["words"]) > 1, F.array(family, first)).otherwise(F.array(family))

    bare = F.regexp_replace(e, "[^0-9A-Za-z]", "")
    norm = F.when(k.isin("email", "ip6"), F.lower(e)).when(k == "phone", F.concat(F.when(e.startswith("+"), "+").otherwise(""), bare)).when(k.isin("card", "national_id", "iban"), bare).otherwise(e)
    return F.when(k == "name", let(_name_parts(e), of_name)).otherwise(F.array(F.concat_ws(_SEP, k, norm)))


def core(key: str, unit: Column, attempt: Column) -> Column:
    """The surrogate of an entity, in normal form."""

    def of(u: Column) -> Column:
        k, e, digest = u["part"][0], u["part"][1], u["digest"]
        script, gender, words = F.get(u["part"], 1), F.get(u["part"], 3), F.get(u["part"], 4)
        family = F.when(script == "cyrillic", _syllables(digest, "cyrillic", attempt + 4)).otherwise(_syllables(digest, "latin", attempt + 4))
        longer = F.when(attempt == 0, "").when(script == "cyrillic", F.concat(F.lit("-"), _syllables(digest, "cyrillic", attempt))).otherwise(F.concat(F.lit("-"), _syllables(digest, "latin", attempt)))
        given = F.concat(_pick_name(digest, gender, script, 0), longer, F.when(words == "3", F.concat(F.lit(" "), _pick_name(digest, gender, script, 4))).otherwise(""))
        local, domain = F.substring_index(e, "@", 1), F.substring_index(e, "@", -1)
        mail = F.concat(_same_form(local, digest), F.lit("@d"), F.substring(_digest(key, domain, F.lit("domain"), F.lit(0)), 1, 10), F.lit(".example.org"))
        address = F.concat_ws(".", *[(F.pmod(_number(digest, 4 * j), F.lit(223 if not j else 256)) + (0 if j else 1)).cast("string") for j in range(4)])
        # a mark that says what sort of secret, bank or country it is stays
        secret = F.when(e.startswith("AKIA"), F.concat(F.lit("AKIA"), _same_form(F.substring(e, F.lit(5), F.length(e)), digest))).otherwise(_same_form(e, digest))
        country = F.regexp_extract(e, rf"^(?:\+(?:[17]|{_TWO_DIGITS}|\d{{3}})|)", 0)
        phone = F.concat(country, _same_form(F.substring(e, F.length(country) + 1, F.length(e)), digest))
        card, iban = let(_same_form(e, digest), lambda m: _with_check(e, m)), let(_same_form(e, digest), lambda m: _account(e, m))
        ip6 = F.translate(_same_form(e, digest), "ghijklmnopqrstuvwxyz", "abcdefabcdefabcdefab")
        out = F.when(k == "family", family).when(k == "given", given).when(k == "email", mail).when(k == "ip", address).when(k == "ip6", ip6)
        return out.when(k == "card", card).when(k == "iban", iban).when(k == "phone", phone).otherwise(secret)

    part = F.split(unit, _SEP)
    return let(F.struct(part.alias("part"), _digest(key, unit, F.lit("unit"), attempt).alias("digest")), of)


def _is_letter_or_digit(c: Column) -> Column:
    return c.between("0", "9") | c.between("a", "z") | c.between("A", "Z")


def _laid_over(e: Column, plain: Column) -> Column:
    """The letters and digits ``plain`` within the punctuation of e."""
    start = F.struct(F.lit("").alias("out"), F.lit(1).alias("at"))

    def step(a: Column, c: Column) -> Column:
        own = _is_letter_or_digit(c)
        return F.struct(F.concat(a["out"], F.when(own, F.substring(plain, a["at"], F.lit(1))).otherwise(c)).alias("out"), (a["at"] + F.when(own, 1).otherwise(0)).alias("at"))

    return F.aggregate(F.split(e, ""), start, step, lambda a: a["out"])


def _recased(e: Column, plain: Column) -> Column:
    """plain with capitals where e has them."""
    return F.array_join(F.transform(F.split(plain, ""), lambda c, i: F.when(F.substring(e, i + 1, F.lit(1)).between("A", "Z"), F.upper(c)).otherwise(c)), "")


def surrogate(key: str, e: Column, attempts: Column | None = None) -> Column:
    """What replaces the mention e. attempts: map of the entities that needed more than one."""

    def attempt(unit: Column) -> Column:
        return F.lit(0) if attempts is None else F.coalesce(F.element_at(attempts, unit), F.lit(0))

    def shown(x: Column) -> Column:
        k, made = x["kind"], x["made"]
        first, local = made[0], F.substring_index(e, "@", 1)
        mail = F.concat(_recased(local, F.substring_index(first, "@", 1)), F.lit("@"), F.substring_index(first, "@", -1))
        name = F.concat(F.regexp_extract(e, rf"^((?:{_TITLE})\.? )", 1), F.when(F.size(made) > 1, F.concat(F.get(made, 1), F.lit(" "))).otherwise(""), first)
        spaced = _laid_over(e, F.regexp_replace(first, "[^0-9A-Za-z]", ""))
        return F.when(k == "email", mail).when(k == "name", name).when(k.isin("phone", "card", "national_id", "iban"), spaced).when(k == "ip6", _recased(e, first)).otherwise(first)

    def with_units(k: Column) -> Column:
        return let(F.struct(k.alias("kind"), F.transform(units(e, k), lambda u: core(key, u, attempt(u))).alias("made")), shown)

    return let(kind(e), with_units)


def mentions(docs: DataFrame, text_column: str = "text") -> DataFrame:
    """(entity) of each mention."""
    return docs.where(hinted(F.col(text_column))).select(F.explode(F.regexp_extract_all(F.col(text_column), F.lit(ENTITY), 0)).alias("entity"))


def retried(docs: DataFrame, key: str, text_column: str = "text", space: Column | None = None) -> DataFrame:
    """(entity, attempt) of the entities whose first surrogate wasn't free. space: for tests, what stands for the surrogate (of the columns entity and attempt)."""
    made = space if space is not None else core(key, F.col("entity"), F.col("attempt"))
    once = mentions(docs, text_column).groupBy("entity").agg(F.count(F.lit(1)).alias("n"))  # spellings are few: their entities are found once each
    found = once.select(F.explode(units(F.col("entity"), kind(F.col("entity")))).alias("entity")).groupBy("entity").agg(F.count(F.lit(1)).alias("n"))
    part = F.split("entity", _SEP)
    scope = F.when(part[0] == "given", F.concat_ws(_SEP, F.slice(part, 1, 3))).otherwise(part[0])  # given names are told apart within their family
    entities = written(found.select("entity", scope.alias("scope"), F.element_at(part, -1).alias("norm")), "entities")
    tried = written(entities.select("entity", "scope", F.lit(0).alias("attempt")).withColumn("surrogate", made), "surrogates")
    real = entities.where(~F.startswith("scope", F.lit("given"))).select("scope", F.col("norm").alias("low"))
    for _ in range(MOST_ATTEMPTS):
        shared = tried.groupBy("scope", "surrogate").agg(F.count(F.lit(1)).alias("n"), F.min(F.struct("attempt", "entity")).alias("keeps")).where("n > 1")
        lose = tried.join(shared, ["scope", "surrogate"]).where(F.struct("attempt", "entity") != F.col("keeps")).select("entity")
        low = F.when(F.col("scope") == "family", F.lower("surrogate")).otherwise(F.col("surrogate"))
        taken = tried.withColumn("low", low).join(real, ["scope", "low"], "left_semi").select("entity")
        again = written(lose.unionByName(taken).distinct(), "collisions")
        if again.isEmpty():
            return tried.where("attempt > 0").select("entity", "attempt")
        more = tried.join(again.withColumn("again", F.lit(True)), "entity", "left").withColumn("attempt", F.col("attempt") + F.when(F.col("again"), 1).otherwise(0)).drop("again", "surrogate")
        tried = written(more.withColumn("surrogate", made), "surrogates")
    raise ValueError(f"no free surrogates after {MOST_ATTEMPTS} attempts: some form has fewer than the corpus has entities")


def n_entities(text: Column) -> Column:
    return F.when(hinted(text), F.regexp_count(text, F.lit(ENTITY))).otherwise(0)


def rewritten(text: Column, replace) -> Column:
    """text with each entity e replaced by replace(e)."""
    found, between = F.regexp_extract_all(text, F.lit(ENTITY), 0), F.split(text, ENTITY, -1)
    swapped = F.transform(F.arrays_zip(between.alias("gap"), found.alias("entity")), lambda x: F.concat(x["gap"], F.when(x["entity"].isNull(), "").otherwise(replace(x["entity"]))))
    return F.when(hinted(text), F.array_join(swapped, "")).otherwise(text)


def pseudonymise(docs: DataFrame, key: str, text_column: str = "text", most_literal: int = MOST_LITERAL, space: Column | None = None) -> DataFrame:
    """docs with the text rewritten; same columns."""
    again = retried(docs, key, text_column, space)
    few = again.limit(most_literal + 1).collect()

    def with_attempts(attempts: Column | None):
        return lambda e: surrogate(key, e, attempts)

    text = F.col(text_column)
    if not few:
        return docs.withColumn(text_column, rewritten(text, with_attempts(None)))
    if len(few) <= most_literal:
        known = F.create_map(*[F.lit(x) for r in few for x in (r["entity"], r["attempt"])])
        return docs.withColumn(text_column, rewritten(text, with_attempts(known)))
    h, m = spare(docs, "hash", "attempts")
    held = docs.where(hinted(text)).select(text.alias("t")).distinct()
    own = held.select(F.sha2("t", 256).alias(h), F.explode(F.array_distinct(F.flatten(F.transform(F.regexp_extract_all("t", F.lit(ENTITY), 0), lambda e: units(e, kind(e)))))).alias("entity")).join(again, "entity")
    maps = own.groupBy(h).agg(F.map_from_entries(F.collect_list(F.struct("entity", "attempt"))).alias(m))
    joined = docs.withColumn(h, F.sha2(text, 256)).join(maps, h, "left")
    return joined.withColumn(text_column, rewritten(text, with_attempts(F.col(m)))).select(*docs.columns)
