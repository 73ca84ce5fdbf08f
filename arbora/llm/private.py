"""Surrogates for personal data and secrets, in DataFrame functions only.

One pattern finds entities: e-mail addresses, secrets, bank accounts, social security numbers, IP
addresses, card and phone numbers, and names after a title.  Each is replaced by a surrogate of its
type and format, made from a keyed hash of the normalised entity: digits become digits, letters
letters of the same case and script, separators stay; a card keeps its first digit and a valid
check digit, a phone its country code, an address its top domain, octets stay octets, and a name
gets a given name of the gender that its title tells.

The same entity gets the same surrogate in every document and spelling (coreference).  A name is
its family name, whatever title, dot or given name stands before it, so `Mr Smith`, `Mr. Smith` and
`Mr John Smith` stay one family; a given name is an entity of its own within its family and gender.
Collision check: no two entities of the corpus share a surrogate and no surrogate is an entity of
the corpus; those that would get another attempt number, until none is left.  From attempt PATIENCE
on, names, e-mail addresses and secrets get longer, so that their surrogates never run out; an
entity of a fixed format that finds none raises an error.  Distinct entities are combined before
they are shuffled, so an entity of a third of all documents is no hot group; attempt numbers other
than 0 go to their documents by a join on the id, or as literals while they are few.  Texts are
searched once; they wait with what was found in the shared folder.

Defined cases: null text stays null with no entities; text without entities stays as it is; a very
long text is searched whole; a name without a title before it is not found; repeated rows get equal
results; rows without id too; other columns pass through, and names of ours that they have get
longer; an empty table gives no rows.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession, Window
from pyspark.sql import functions as F

from .frames import free_name, settle, table, text_key

KEY = "surrogates-1"
#: Attempt numbers up to this many are literals of the plan; more are joined by document.
LITERALS = 200
#: Each so many attempts make a surrogate that may be longer one syllable, letter or digit longer.
PATIENCE = 8
#: Titles that tell a gender, and titles that do not (fixed values).
MALE = "Mr|Herr|Monsieur|Señor|Sr|Господин"
FEMALE = "Mrs|Ms|Miss|Frau|Madame|Mme|Mlle|Señora|Señorita|Sra|Госпожа"
NEUTRAL = "Dr|Prof|Professor|Doctor"
#: Patterns by type (fixed values), in the order in which they are tried.
PATTERNS = {
    "email": "(?<![\\p{L}\\p{N}._%+-])[\\p{L}\\p{N}._%+-]++@[\\p{L}\\p{N}-]++(?:\\.[\\p{L}\\p{N}-]++)++",
    "secret": "(?<=(?i:token|password|passwd|secret|api_key|api-key|apikey) {0,2}[=:] {0,2}[\"']?)[^\\s\"'|,;=:]{6,}|(?<![0-9A-Za-z])(?:[0-9a-f]{32,}|[0-9A-F]{32,}|AKIA[0-9A-Z]{16}|sk-[0-9A-Za-z]{20,}|ghp_[0-9A-Za-z]{36})(?![0-9A-Za-z])",
    "iban": "(?<![0-9A-Za-z])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){3,7}(?: ?[A-Z0-9]{1,3})?(?![0-9A-Za-z])",
    "ssn": "(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "ip": "(?<![0-9.])(?:[0-9]{1,3}\\.){3}[0-9]{1,3}(?!\\.?[0-9])",
    "phone": "(?<![0-9+])\\+[0-9]{1,3}(?:[ .-]?\\(?[0-9]{2,4}\\)?){2,5}(?![0-9])|(?<![0-9(])\\([0-9]{3}\\) ?[0-9]{3}[ .-][0-9]{4}(?![0-9])|(?<![0-9.-])[0-9]{3}[.-][0-9]{3}[.-][0-9]{4}(?![0-9])",
    "card": "(?<![0-9])(?:[0-9]{4}[ -]?){3}[0-9]{1,7}(?![0-9])",
    "name": f"(?<![\\p{{L}}])(?:{MALE}|{FEMALE}|{NEUTRAL})\\.? \\p{{Lu}}[\\p{{L}}'-]+(?: \\p{{Lu}}[\\p{{L}}'-]+)?",
}
ANY = "|".join(PATTERNS.values())
#: A text without any of these has no entity: every pattern above holds one of them.
HINT = f"[0-9@]|(?:{MALE}|{FEMALE}|{NEUTRAL})\\.? \\p{{Lu}}|(?i:token|password|passwd|secret|api.?key) {{0,2}}[=:]|[A-Fa-f]{{32}}|AKIA|sk-|ghp_"
#: Given names by gender and script (fixed values).
GIVEN = {
    "male": ["Adrian", "Bruno", "Carl", "David", "Emil", "Felix", "Georg", "Hugo", "Ivan", "Jonas", "Karl", "Leo", "Marco", "Noah", "Oscar", "Paul"],
    "female": ["Alma", "Bella", "Clara", "Dora", "Emma", "Freya", "Greta", "Hanna", "Ida", "Julia", "Karin", "Lena", "Maria", "Nora", "Olga", "Paula"],
    "neutral": ["Alex", "Charlie", "Jamie", "Jordan", "Kim", "Luca", "Mika", "Noel", "Robin", "Sam", "Sascha", "Toni", "Kai", "Dominique", "Sidney", "Chris"],
}
CYRILLIC = {"male": ["Антон", "Борис", "Виктор", "Глеб", "Игорь", "Кирилл", "Олег", "Павел"], "female": ["Анна", "Вера", "Дарья", "Елена", "Ирина", "Мария", "Ольга", "Софья"], "neutral": ["Саша", "Женя", "Валя", "Слава"]}
SYLLABLES = ["ba", "den", "fel", "gar", "hol", "ken", "lam", "mar", "nor", "pel", "ras", "sten", "tor", "val", "wen", "zim"]
SYLLABLES_CYRILLIC = ["бар", "ден", "гор", "зим", "кос", "лав", "мар", "нов", "пет", "рад", "сол", "тур", "вол", "жар", "фед", "шин"]
ACCENTED = "áéíóúàèìòùäöüñç"


def kind_of(m: Column) -> Column:
    """Type of a found entity: the first whose pattern is all of it; a secret may look like anything."""
    whole = {k: "^(?:" + v + ")$" for k, v in PATTERNS.items() if k != "secret"}
    out = F.when(m.rlike(whole["email"]), "email")
    for k in ("iban", "ssn", "ip", "phone", "card", "name"):
        out = out.when(m.rlike(whole[k]), k)
    return out.otherwise("secret")


def _title(m: Column) -> Column:
    return F.regexp_extract(m, f"^(?:{MALE}|{FEMALE}|{NEUTRAL})\\.? ", 0)


def _gender(m: Column) -> Column:
    title = _title(m)
    return F.when(title.rlike(f"^(?:{MALE})\\.? $"), "male").when(title.rlike(f"^(?:{FEMALE})\\.? $"), "female").otherwise("neutral")


def _family(m: Column) -> Column:
    return F.substring_index(m, " ", -1)


def _given(m: Column) -> Column:
    """The given name between title and family name, or an empty string."""
    rest = F.substring(m, F.length(_title(m)) + 1, F.length(m))
    return F.when(rest.contains(" "), F.substring_index(rest, " ", 1)).otherwise("")


def normal(m: Column, kind: Column) -> Column:
    """One form for all spellings of an entity."""
    return (
        F.when(kind.isin("ssn", "phone", "card"), F.regexp_replace(m, "[^0-9]", ""))
        .when(kind == "iban", F.regexp_replace(m, " ", ""))
        .when(kind == "secret", m)
        .when(kind == "name", F.lower(_family(m)))
        .when(kind == "given", F.concat_ws(" ", _gender(m), F.lower(_given(m)), F.lower(_family(m))))
        .otherwise(F.lower(m))
    )


def _stream(kind: Column, norm: Column, attempt: Column) -> Column:
    """Two hex digits for each character, by a keyed hash."""
    blocks = F.sequence(F.lit(0), F.floor(F.length(norm) / 32).cast("int") + 1)
    return F.array_join(F.transform(blocks, lambda b: F.sha2(F.concat_ws("|", F.lit(KEY), kind, norm, attempt.cast("string"), b.cast("string")), 256)), "")


def _number(stream: Column, i: Column) -> Column:
    return F.conv(F.substring(stream, i * 2 + 1, F.lit(2)), 16, 10).cast("int")


def _pick(letters: str | list[str], n: Column) -> Column:
    if isinstance(letters, str):
        return F.substring(F.lit(letters), n % len(letters) + 1, F.lit(1))
    return F.element_at(F.array(*[F.lit(x) for x in letters]), n % len(letters) + 1)


def _filled(m: Column, stream: Column, keep: Column, last: Column) -> Column:
    """Characters replaced by others of their class, but the first `keep` and those from `last` on (letters and digits count)."""
    start = F.struct(F.lit("").alias("out"), F.lit(0).alias("i"))

    def step(s: Column, c: Column) -> Column:
        n = _number(stream, s["i"])
        new = (
            F.when((s["i"] < keep) | (s["i"] >= last), c)
            .when(c.rlike("[0-9]"), _pick("0123456789", n))
            .when(c.rlike("[a-z]"), _pick("abcdefghijklmnopqrstuvwxyz", n))
            .when(c.rlike("[A-Z]"), _pick("ABCDEFGHIJKLMNOPQRSTUVWXYZ", n))
            .when(c.rlike("[а-яё]"), _pick("абвгдежзиклмнопрстуфхцчшэюя", n))
            .when(c.rlike("[α-ω]"), _pick("αβγδεζηθικλμνξοπρστυφχψω", n))
            .when(c.rlike("[ß-ÿ]"), _pick(ACCENTED, n))
            .when(c.rlike("[À-Þ]"), F.upper(_pick(ACCENTED, n)))
            .otherwise(c)
        )
        return F.struct(F.concat(s["out"], new).alias("out"), (s["i"] + F.when(c.rlike("[\\p{L}\\p{N}]"), 1).otherwise(0)).alias("i"))

    return F.aggregate(F.filter(F.split(m, ""), lambda c: c != ""), start, step, lambda s: s["out"])


def _hex_filled(m: Column, stream: Column) -> Column:
    chars = F.filter(F.split(m, ""), lambda c: c != "")
    upper = m.rlike("[A-F]")
    one = lambda i: F.when(upper, _pick("0123456789ABCDEF", _number(stream, i))).otherwise(_pick("0123456789abcdef", _number(stream, i)))
    return F.array_join(F.transform(chars, lambda c, i: one(i)), "")


def _luhn(digits: Column) -> Column:
    """Check digit that goes behind the digits."""
    d = F.reverse(F.transform(F.filter(F.split(digits, ""), lambda c: c != ""), lambda c: c.cast("int")))
    doubled = F.transform(d, lambda x, i: F.when(i % 2 == 0, F.when(x * 2 > 9, x * 2 - 9).otherwise(x * 2)).otherwise(x))
    return ((10 - F.aggregate(doubled, F.lit(0), lambda a, x: a + x) % 10) % 10).cast("string")


def _card(m: Column, stream: Column) -> Column:
    """As many digits, the first kept and the last a check digit, put back between the separators."""
    n = F.length(F.regexp_replace(m, "[^0-9]", ""))
    rough = _filled(m, stream, F.lit(1), n)
    body = F.regexp_replace(rough, "[^0-9]", "")
    check = _luhn(F.substring(body, F.lit(1), n - 1))
    return F.concat(F.regexp_replace(rough, "[0-9]([^0-9]*)$", ""), check)


def _longer(pick, start: Column, attempt: Column) -> Column:
    """pick(i) for the numbers i from `start` on, one more each PATIENCE attempts; none before."""
    more = F.floor(attempt / PATIENCE).cast("int")
    return F.when(more > 0, F.array_join(F.transform(F.sequence(start, start + more - 1), pick), "")).otherwise("")


def _family_name(m: Column, stream: Column, attempt: Column) -> Column:
    cyrillic = _family(m).rlike("\\p{IsCyrillic}")
    syllable = lambda i: F.when(cyrillic, _pick(SYLLABLES_CYRILLIC, _number(stream, i))).otherwise(_pick(SYLLABLES, _number(stream, i)))
    return F.initcap(F.concat(*[syllable(F.lit(i)) for i in (1, 2, 3, 4)], _longer(syllable, F.lit(5), attempt)))


def _given_name(m: Column, stream: Column, attempt: Column) -> Column:
    cyrillic = _given(m).rlike("\\p{IsCyrillic}")
    gender, first = _gender(m), _number(stream, F.lit(0))
    out = F.lit("")
    for g in GIVEN:
        out = F.when(gender == g, F.when(cyrillic, _pick(CYRILLIC[g], first)).otherwise(_pick(GIVEN[g], first))).otherwise(out)
    syllable = lambda i: F.when(cyrillic, _pick(SYLLABLES_CYRILLIC, _number(stream, i))).otherwise(_pick(SYLLABLES, _number(stream, i)))
    return F.concat(out, _longer(syllable, F.lit(1), attempt))


def surrogate(m: Column, kind: Column, norm: Column, attempt: Column) -> Column:
    """What replaces the entity; of a name its family name, of a given name that alone."""
    stream = _stream(kind, norm, attempt)
    every = F.length(m)
    letters = _longer(lambda i: _pick("abcdefghijklmnopqrstuvwxyz", _number(stream, i)), F.length(norm), attempt)
    digits = _longer(lambda i: _pick("0123456789", _number(stream, i)), F.length(norm), attempt)
    octets = F.array_join(F.transform(F.split(m, "\\."), lambda o, i: (_number(stream, i) % 254 + 1).cast("string")), ".")
    top = F.length(F.regexp_replace(F.regexp_extract(m, "^(.*)\\.", 1), "[^\\p{L}\\p{N}]", ""))
    code = F.length(F.regexp_extract(m, "^\\+([0-9]{1,3})[ .(-]", 1))
    return (
        F.when(kind == "email", F.concat(letters, _filled(m, stream, F.lit(0), top)))
        .when(kind == "ip", octets)
        .when(kind == "card", _card(m, stream))
        .when(kind == "phone", _filled(m, stream, code, every))
        .when(kind == "iban", _filled(m, stream, F.lit(2), every))
        .when(kind == "name", _family_name(m, stream, attempt))
        .when(kind == "given", _given_name(m, stream, attempt))
        .when((kind == "secret") & m.rlike("^(?:[0-9a-f]+|[0-9A-F]+)$"), F.concat(_hex_filled(m, stream), digits))
        .when(kind == "secret", F.concat(_filled(m, stream, F.lit(0), every), digits))
        .otherwise(_filled(m, stream, F.lit(0), every))
    )


def found(text: Column) -> Column:
    """Entities of a text in order: (m, kind, norm)."""
    hits = F.when(text.rlike(HINT), F.regexp_extract_all(text, F.lit(ANY), 0)).otherwise(F.array().cast("array<string>"))
    typed = F.transform(hits, lambda m: F.struct(m.alias("m"), kind_of(m).alias("kind")))
    return F.transform(typed, lambda e: F.struct(e["m"].alias("m"), e["kind"].alias("kind"), normal(e["m"], e["kind"]).alias("norm")))


def units(entities: Column) -> Column:
    """The entities with the given names among them as entities of their own."""
    given = F.transform(F.filter(entities, lambda e: (e["kind"] == "name") & (_given(e["m"]) != "")), lambda e: F.struct(e["m"].alias("m"), F.lit("given").alias("kind"), normal(e["m"], F.lit("given")).alias("norm")))
    return F.concat(entities, given)


def attempts(entities: DataFrame, most: int = 20) -> DataFrame:
    """kind, norm, attempt > 0 of entities (kind, norm, m) whose first surrogate is taken.

    An error after `most` rounds in a row in which no entity found a surrogate.
    """
    known = settle(entities.groupBy("kind", "norm").agg(F.min("m").alias("m")), "entities")
    state = known.withColumn("attempt", F.lit(0))
    real = known.select("kind", F.col("norm").alias("made"), F.lit(1).alias("real"))
    left, idle = None, 0
    while True:
        new = state.withColumn("s", surrogate(F.col("m"), F.col("kind"), F.col("norm"), F.col("attempt")))
        of_given = F.concat_ws(" ", F.substring_index("norm", " ", 1), F.lower("s"), F.substring_index("norm", " ", -1))
        made = new.withColumn("made", F.when(F.col("kind") == "given", of_given).otherwise(normal(F.col("s"), F.col("kind")))).drop("s")
        rank = F.row_number().over(Window.partitionBy("kind", "made").orderBy("attempt", "norm"))
        # who has the surrogate first keeps it, unless it is an entity itself
        bad = made.withColumn("r", rank).join(real, ["kind", "made"], "left").withColumn("again", (F.col("r") > 1) | F.col("real").isNotNull())
        state = settle(bad.select("kind", "norm", "m", F.when(F.col("again"), F.col("attempt") + 1).otherwise(F.col("attempt")).alias("attempt"), "again"), "attempts")
        waiting = state.where("again").count()
        if not waiting:
            break
        idle = idle + 1 if waiting == left else 0
        if idle == most:
            raise ValueError(f"{waiting} entities find no surrogate of their format that is not taken")
        left = waiting
        state = state.drop("again")
    return state.where("attempt > 0").select("kind", "norm", "attempt")


def with_surrogates(docs: DataFrame) -> DataFrame:
    """All columns of docs with the text changed, and n_entities and kinds (sorted types found)."""
    mark, extra, own, key = (free_name(docs.columns, x) for x in ("_found", "_attempts", "_doc", "_text_key"))
    number, kinds = free_name(docs.columns, "n_entities"), free_name(docs.columns, "kinds")
    marked = settle(docs.withColumn(mark, found(F.col("text"))), "found")
    each = F.explode(units(F.col(mark))).alias("e")
    again = attempts(marked.select(each).select("e.kind", "e.norm", "e.m"))
    rows = again.limit(LITERALS + 1).collect()
    if len(rows) <= LITERALS:
        pairs = [x for r in rows for x in (F.lit(f"{r['kind']}|{r['norm']}"), F.lit(r["attempt"]))]
        marked = marked.withColumn(extra, F.create_map(*pairs) if pairs else F.lit(None).cast("map<string,int>"))
    else:
        marked = marked.withColumn(key, text_key())
        at = marked.select(F.col("doc_id").alias(own), F.col(key).alias("_k"), each).select(own, "_k", "e.kind", "e.norm").distinct()
        found_at = at.join(again, ["kind", "norm"]).groupBy(own, "_k").agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws("|", "kind", "norm").alias("k"), "attempt"))).alias(extra))
        marked = marked.join(found_at.hint("shuffle_hash"), marked["doc_id"].eqNullSafe(found_at[own]) & (marked[key] == found_at["_k"]), "left").drop(own, "_k", key)
    attempt = lambda kind, norm: F.coalesce(F.try_element_at(F.col(extra), F.concat_ws("|", kind, norm)), F.lit(0))

    def replaced(e: Column) -> Column:
        new = surrogate(e["m"], e["kind"], e["norm"], attempt(e["kind"], e["norm"]))
        of_given, given = normal(e["m"], F.lit("given")), _given(e["m"])
        first = F.when(given != "", F.concat(surrogate(e["m"], F.lit("given"), of_given, attempt(F.lit("given"), of_given)), F.lit(" "))).otherwise("")
        return F.when(e["kind"] == "name", F.concat(_title(e["m"]), first, new)).otherwise(new)

    between = F.split(F.col("text"), ANY, -1)
    text = F.when(F.size(mark) == 0, F.col("text")).otherwise(F.array_join(F.zip_with(between, F.transform(F.col(mark), replaced), lambda a, b: F.concat(a, F.coalesce(b, F.lit("")))), ""))
    return marked.withColumns({"text": F.when(F.col("text").isNotNull(), text), number: F.greatest(F.size(mark), F.lit(0)).cast("long"), kinds: F.array_sort(F.array_distinct(F.transform(F.col(mark), lambda e: e["kind"])))}).drop(mark, extra)


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select(F.col("doc_id").cast("long").alias("doc_id"), "text")
    return with_surrogates(docs).select("doc_id", "text", "n_entities", F.array_join("kinds", ",").alias("kinds"))
