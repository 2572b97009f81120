"""Personal data replaced by keyed surrogates, with DataFrame functions only.

One pattern finds all kinds; a text is cut at its matches, each match is rewritten, and the pieces are joined again. Names are found
by titles, by given names, and by words that introduce them; every word of a name so found is then found wherever it stands alone
in the same text. A surrogate keeps the kind, length, script, case and punctuation of what it stands for. Its characters come from a
Feistel network over the places of each class (digits, vowels, consonants, hexadecimal digits, accented, Greek and Cyrillic letters),
whose rounds are keyed by SHA-512. Addresses of the internet are four places of 256; card numbers keep the distance of their check
digit, so a valid one stays valid; names are rewritten word by word, given names from the list of their own gender; top domains,
country codes of phones, titles and the words before a secret stay.

A surrogate is a candidate until all entities of the corpus agree: one that is itself an entity of the corpus, or that another
entity has got, is passed over and the entity gets the candidate of the next turn (assigned()); from LONGER turns on names grow by
a syllable, so that a crowded form ends. So distinct entities have distinct surrogates, none takes the form of another entity, and
the same entity has the same surrogate everywhere. Entities that don't get their first candidate are joined to the texts that
hold them; for all others the candidate is worked out in place.

Cases: null texts stay null; empty texts and texts without an entity stay as they are; repeated entities and repeated rows get the
same surrogate; an entity that two kinds could claim is the one named first in KINDS; of two entities with one candidate the first
in order of text has it; a very long text is one row like any other; an empty table gives an empty table; other columns are kept,
whatever their names, but for n_entities, which is added or replaced. A form of which every value occurs (nine digits at 10 ** 9
entities) ends with an error and not with a shared surrogate.
"""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from latticetext.llm.common import Stage, row_key

# Given names by gender, words before names, and patterns.
FEMALE = "Mary Anna Emma Sarah Julia Laura Maria Sophie Claire Elena Lucia Carmen Ingrid Greta Hannah Alice Jane Susan Linda Karen Nancy Betty Helen Sandra Donna Carol Ruth Sharon Michelle Emily Amy Angela Rebecca Kathleen Martina Monika Petra Sabine Isabelle Camille Chloé Amélie Pilar Dolores Rosa Teresa Fatima Aisha Leila Mei Yuki Priya Olga Natalia Svetlana Ivana Nina Eva Marta Chiara Giulia Zoe Amina Ngozi".split()
MALE = "James John Robert Michael William David Richard Joseph Thomas Charles Daniel Matthew Anthony Mark Steven Paul Andrew Joshua Kenneth Kevin Brian George Edward Peter Hans Jürgen Klaus Stefan Wolfgang Dieter Pierre Jacques Michel François Antoine Carlos José Juan Miguel Pedro Luis Javier Diego Pablo Fernando Manuel Mohammed Ahmed Omar Hassan Wei Hiroshi Raj Arjun Ivan Sergei Dmitri Giovanni Marco Luca Sven Lars Erik Piotr Kwame Chidi".split()
FEMALE_TITLES, MALE_TITLES, OTHER_TITLES = "Mrs Ms Miss Frau Madame Mme Señora Sra".split(), "Mr Herr Monsieur Señor".split(), ["Dr", "Prof"]
CUES = ["name is", "named", "called", "name:", "Name:", "Author:", "author:", "Contact:", "contact", "Attn:", "Dear", "Regards,", "regards,", "Sincerely,", "Signed,", "signed", "by", "Patient:", "Client:", "heißt", "Autor:", "Liebe", "Lieber", "appelle", "Auteur :", "llamo", "llama", "Estimada", "Estimado"]
_NAME = r"\p{Lu}\p{L}*\p{Ll}(?:[-']\p{Lu}\p{L}*\p{Ll})?"
KINDS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9][A-Za-z0-9._%+-]*+@[A-Za-z0-9](?:[A-Za-z0-9-]*\.)+[A-Za-z]{2,}",
    "secret": r"(?<![A-Za-z])(?i:password|passwd|pwd|token|secret|api[_-]?key|access[_-]?key)[ ]?[=:][ ]?[\"']?[A-Za-z0-9_+/-]{8,}",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?:[ ]?[A-Z0-9]{4}){3,7}(?:[ ]?[A-Z0-9]{1,3})?(?![A-Za-z0-9])",
    "ip": r"(?<![0-9.])(?:(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])\.){3}(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])(?![0-9]|\.[0-9])",
    "card": r"(?<![0-9+])(?:[0-9]{13,19}|[0-9]{4}(?:[ -][0-9]{4}){3}(?:[ -][0-9]{3})?|[0-9]{4}[ -][0-9]{6}[ -][0-9]{5})(?![0-9])",
    "phone": r"(?<![0-9A-Za-z])(?:\+1[ .-]?\(?[0-9]{3}\)?[ .-]?[0-9]{3}[ .-]?[0-9]{4}|\+[0-9]{1,3}[ .-]?(?:\([0-9]{1,4}\)[ .-]?)?[0-9](?:[ .-]?[0-9]){5,11}|\([0-9]{3}\)[ .-]?[0-9]{3}[ .-][0-9]{4}|[0-9]{3}[.-][0-9]{3}[.-][0-9]{4})(?![0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "titled": rf"(?=[A-Z])(?<!\p{{L}})(?:{'|'.join(FEMALE_TITLES + MALE_TITLES + OTHER_TITLES)})\.?[ ]{_NAME}(?:[ ]{_NAME})?",
    "name": rf"(?=[A-Z])(?<!\p{{L}})(?:{'|'.join(FEMALE + MALE)})[ ]{_NAME}(?!\p{{L}})",
    "cued": rf"(?=\p{{Lu}})(?<=(?<!\p{{L}})(?:{'|'.join(CUES)})[ \n]){_NAME}[ ]{_NAME}(?!\p{{L}})",
}
PATTERN = "|".join(f"(?:{p})" for p in KINDS.values())
#: All kinds but names hold one of SIGNS; a text without any is searched for names alone.
SIGNS, NAMES = "[0-9@=:]", "|".join(f"(?:{KINDS[k]})" for k in ("titled", "name", "cued"))
DIGITS, HEX, VOWELS, CONSONANTS, ACCENTED = "0123456789", "0123456789abcdef", "aeiou", "bcdfghjklmnpqrstvwxyz", "àáâãäåæçèéêëìíîïñòóôõöøùúûüýœąćčďęěğłńňőřśšťůűźżž"
GREEK, CYRILLIC = "αβγδεζηθικλμνξοπρστυφχψω", "абвгдежзийклмнопрстуфхцчшщъыьэюя"
_CLASSES = (DIGITS, VOWELS, CONSONANTS, ACCENTED, GREEK, CYRILLIC)
ROUNDS = 4
#: Turns after which names grow, and turns at most.
LONGER, TURNS = 6, 40


def _let(value: Column, use: Callable[[Column], Column]) -> Column:
    """use(value) with value worked out once."""
    return F.transform(F.array(value), use)[0]


def _stream(key: Column, *of: Column) -> Column:
    return F.sha2(F.concat_ws("|", key, *of), 512)


def _byte(stream: Column, i: Column) -> Column:
    return F.conv(F.substring(stream, 2 * F.pmod(i, F.lit(64)) + 1, F.lit(2)), 16, 10).cast("int")


def _moved(half: Column, other: Column, alphabets: tuple[str, ...], key: Column, round_: int) -> Column:
    """A half with each place moved along its own alphabet by a stream that depends on the other half."""
    every = F.lit("".join(alphabets))
    places = F.filter(F.split(half, ""), lambda c: c != "")

    def step(c: Column, i: Column, stream: Column) -> Column:
        def at(p: Column) -> Column:
            out, start = p, 0
            for a in alphabets:
                here = F.pmod(p - start + _byte(stream, i), F.lit(len(a))) + start
                out = here if len(alphabets) == 1 else F.when((p >= start) & (p < start + len(a)), here).otherwise(out)
                start += len(a)
            return F.substring(every, out + 1, F.lit(1))

        return _let(F.instr(every, c) - 1, at)

    return _let(_stream(key, F.lit(round_), F.length(half), other), lambda stream: F.array_join(F.transform(places, lambda c, i: step(c, i, stream)), ""))


def _permuted(chars: Column, alphabets: tuple[str, ...], key: Column) -> Column:
    """A string under a keyed permutation of all strings whose places have the same alphabets."""

    def rounds(s: Column) -> Column:
        cut = F.floor(F.length(s) / 2).cast("int")
        state = F.struct(F.substring(s, F.lit(1), cut).alias("x"), F.substring(s, cut + 1, F.length(s)).alias("y"))

        def turn(r: int):
            if r % 2:
                return lambda t: F.struct(_moved(t["x"], t["y"], alphabets, key, r).alias("x"), t["y"].alias("y"))
            return lambda t: F.struct(t["x"].alias("x"), _moved(t["y"], t["x"], alphabets, key, r).alias("y"))

        for r in range(ROUNDS):
            state = _let(state, turn(r))
        return _let(state, lambda t: F.concat(t["x"], t["y"]))

    return F.when(chars == "", chars).otherwise(_let(chars, rounds))


def _only(body: Column, alphabet: str) -> Column:
    return F.regexp_replace(body, f"[^{alphabet}]", "")


def _filled(body: Column, chars: Column, alphabet: str) -> Column:
    """body with its k-th character of the alphabet replaced by the k-th of chars; case stays."""

    def all_(new: Column) -> Column:
        def step(acc: Column, c: Column) -> Column:
            low = F.lower(c)
            is_ = F.instr(F.lit(alphabet), low) > 0
            put = F.when(is_, F.substring(new, acc["k"], F.lit(1))).otherwise(c)
            return F.struct(F.concat(acc["s"], F.when(c == low, put).otherwise(F.upper(put))).alias("s"), (acc["k"] + is_.cast("int")).alias("k"))

        start = F.struct(F.lit("").alias("s"), F.lit(1).alias("k"))
        return F.aggregate(F.filter(F.split(body, ""), lambda c: c != ""), start, step, lambda acc: acc["s"])

    return _let(chars, all_)


def _by_class(body: Column, key: Column) -> Column:
    every = "".join(_CLASSES)
    return _filled(body, _permuted(_only(F.lower(body), every), _CLASSES, key), every)


def _ip(match: Column, key: Column) -> Column:
    four = F.transform(F.split(match, r"\."), lambda x: x.cast("int"))

    def turn(r: int):
        def one(t: Column) -> Column:
            mine, other = (F.slice(t, 1, 2), F.slice(t, 3, 2)) if r % 2 else (F.slice(t, 3, 2), F.slice(t, 1, 2))
            new = _let(_stream(key, F.lit(r), F.array_join(other.cast("array<string>"), ".")), lambda s: F.transform(mine, lambda x, i: F.pmod(x + _byte(s, i), F.lit(256)).cast("int")))
            return F.concat(new, other) if r % 2 else F.concat(other, new)

        return one

    state = four
    for r in range(ROUNDS):
        state = _let(state, turn(r))
    return F.array_join(state.cast("array<string>"), ".")


def _luhn(digits: Column) -> Column:
    """The check digit that these digits ask for."""
    each = F.transform(F.filter(F.split(F.reverse(digits), ""), lambda c: c != ""), lambda c, i: F.when(i % 2 == 0, c.cast("int") * 2 - F.when(c.cast("int") > 4, 9).otherwise(0)).otherwise(c.cast("int")))
    return F.pmod(F.lit(10) - F.pmod(F.aggregate(each, F.lit(0), lambda a, x: a + x), F.lit(10)), F.lit(10))


def _card(match: Column, key: Column) -> Column:
    def numbers(d: Column) -> Column:
        head, last = F.substring(d, F.lit(1), F.length(d) - 1), F.substring(d, F.length(d), F.lit(1)).cast("int")
        new = lambda h: F.concat(h, F.pmod(_luhn(h) + last - _luhn(head), F.lit(10)).cast("string"))
        return _filled(match, _let(_permuted(head, (DIGITS,), key), new), DIGITS)

    return _let(_only(match, DIGITS), numbers)


def _turned(key: str, kind: str | Column, turn: Column | None) -> Column:
    kind = F.lit(kind) if isinstance(kind, str) else kind
    return F.concat(F.lit(key) if turn is None else F.when(turn == 0, key).otherwise(F.concat(F.lit(key + "#"), turn.cast("string"))), F.lit("|"), kind)


def _word(word: Column, key: str, turn: Column | None = None) -> Column:
    """The candidate for a word of a name: a given name moves along the list of its gender, others by class; from LONGER turns on a
    syllable is added for each turn."""
    keyed = _turned(key, "name", turn)
    syllable = F.when(word.rlike(r"\p{IsCyrillic}"), "ба").when(word.rlike(r"\p{IsGreek}"), "βα").otherwise("ba")
    more = F.lit(0) if turn is None else F.greatest(turn - LONGER + 1, F.lit(0))

    def of(plain: Column) -> Column:
        out = plain
        for people, end in ((FEMALE, "a"), (MALE, "o")):
            names = F.array(*[F.lit(n) for n in people])
            step = F.conv(F.substring(_stream(keyed, F.lit(people[0])), 1, 8), 16, 10).cast("long")
            place = (F.pmod(F.array_position(names, word) - 1 + 1 + F.pmod(step, F.lit(len(people) - 1)), F.lit(len(people))) + 1).cast("int")
            listed = F.when(more == 0, F.try_element_at(names, place)).otherwise(F.concat(plain, F.lit(end)))  # by then the list is used up
            out = F.when(F.array_contains(names, word), listed).otherwise(out)
        return out

    return _let(_by_class(word if turn is None else F.concat(word, F.repeat(syllable, more)), keyed), of)


def kind_of(match: Column) -> Column:
    """Names of all kinds, and words of them that stand alone, are of the kind name."""
    out = F.lit("name")
    for kind, pattern in reversed(KINDS.items()):
        if kind not in ("titled", "name", "cued"):
            out = F.when(match.rlike(f"^(?:{pattern})$"), F.lit(kind)).otherwise(out)
    return F.when(match.rlike(SIGNS), out).otherwise(F.lit("name"))


_TITLE = rf"^(?:{'|'.join(FEMALE_TITLES + MALE_TITLES + OTHER_TITLES)})\.? "


def _value(kind: Column, match: Column, key: str, turn: Column | None = None) -> Column:
    """The candidate for a match that is no name."""
    keyed = _turned(key, kind, turn)
    first = lambda pattern: F.regexp_extract(match, pattern, 0)
    lead = F.when(kind == "secret", first(r"^[^=:]*[=:] ?[\"']?")).when(kind == "phone", first(r"^\+[0-9]{1,3}(?=[ .(-])")).otherwise(F.lit(""))
    tail = F.when(kind == "email", F.regexp_extract(match, r"\.[A-Za-z]+$", 0)).otherwise(F.lit(""))

    def rest(p: Column) -> Column:
        body = F.substring(match, F.length(p["lead"]) + 1, F.length(match) - F.length(p["lead"]) - F.length(p["tail"]))

        def rewritten(b: Column) -> Column:
            hexes = (kind == "secret") & b.rlike("^[0-9a-f]+$")
            return F.when(kind == "ip", _ip(b, keyed)).when(kind == "card", _card(b, keyed)).when(hexes, _permuted(b, (HEX,), F.concat(keyed, F.lit("|hex")))).otherwise(_by_class(b, keyed))

        return F.concat(p["lead"], _let(body, rewritten), p["tail"])

    return _let(F.struct(lead.alias("lead"), tail.alias("tail")), rest)


def candidate(kind: Column, entity: Column, key: str, turn: Column | None = None) -> Column:
    """What an entity is replaced by if no other entity stands in the way. Turn 0 and none are the same."""
    return F.when(kind == "name", _word(entity, key, turn)).otherwise(_value(kind, entity, key, turn))


def _pieces(match: Column) -> Column:
    """(kind, entity) of a match: the words of a name, without its title; else the match, an e-mail address in lower case."""

    def of(kind: Column) -> Column:
        words = F.filter(F.split(F.regexp_replace(match, _TITLE, ""), " "), lambda w: w != "")
        whole = F.array(F.when(kind == "email", F.lower(match)).otherwise(match))
        return F.transform(F.when(kind == "name", words).otherwise(whole), lambda e: F.struct(kind.alias("kind"), e.alias("entity")))

    return _let(kind_of(match), of)


def _cased(value: Column, like: Column) -> Column:
    """value with capitals where `like`, of the same length, has them."""
    chars = lambda c: F.filter(F.split(c, ""), lambda x: x != "")
    return F.array_join(F.zip_with(chars(value), chars(like), lambda v, c: F.when(c != F.lower(c), F.upper(v)).otherwise(v)), "")


def _rewritten(match: Column, key: str, others: Column | None) -> Column:
    """A match with its surrogates; others: a map from kind|entity for those that don't have their first candidate."""

    def known(kind: Column, entity: Column, plain: Column) -> Column:
        return plain if others is None else F.coalesce(F.try_element_at(others, F.concat_ws("|", kind, entity)), plain)

    def of(kind: Column) -> Column:
        title = F.regexp_extract(match, _TITLE, 0)
        words = F.split(F.substring(match, F.length(title) + 1, F.length(match)), " ")
        named = F.concat(title, F.array_join(F.transform(words, lambda w: known(kind, w, _word(w, key))), " "))
        whole = _value(kind, match, key)
        if others is not None:
            canonical = F.when(kind == "email", F.lower(match)).otherwise(match)
            other = F.try_element_at(others, F.concat_ws("|", kind, canonical))
            whole = F.coalesce(F.when(kind == "email", _cased(other, match)).otherwise(other), whole)
        return F.when(kind == "name", named).otherwise(whole)

    return _let(kind_of(match), of)


def _found(text: Column) -> Column:
    """(ms, pattern): a text's matches, and the pattern that cuts it at them: the fixed one, and the words of names found by it."""
    matches = lambda pattern: F.regexp_extract_all(text, pattern, F.lit(0))
    first = F.when(text.rlike(SIGNS), matches(F.lit(PATTERN))).otherwise(matches(F.lit(NAMES)))

    def widened(ms: Column) -> Column:
        names = F.filter(ms, lambda m: ~m.rlike(SIGNS))
        words = F.array_distinct(F.flatten(F.transform(names, lambda m: F.split(F.regexp_replace(m, _TITLE, ""), " "))))
        pattern = F.concat(F.lit(PATTERN + r"|(?<!\p{L})(?:"), F.array_join(words, "|"), F.lit(r")(?!\p{L})"))
        more = lambda p: F.struct(matches(p).alias("ms"), p.alias("pattern"))
        return F.when(F.size(words) > 0, _let(pattern, more)).otherwise(F.struct(ms.alias("ms"), F.lit(PATTERN).alias("pattern")))

    return _let(first, widened)


def _built(spark: SparkSession, name: tuple, make: Callable[[], Column]) -> Column:
    """A column made once for each Spark context: building one takes thousands of calls of the JVM."""
    held = spark.sparkContext.__dict__.setdefault("_latticetext_columns", {})
    if name not in held:
        held[name] = make()
    return held[name]


def entities(docs: DataFrame, text: str = "text") -> DataFrame:
    """(kind, entity) of all that is found in the corpus, each once."""
    ms = _built(docs.sparkSession, ("found",), lambda: _found(F.col("said"))["ms"])
    found = docs.select(F.col(f"`{text}`").alias("said")).select(F.explode(ms).alias("m")).distinct()
    return found.select(F.inline(_pieces(F.col("m")))).distinct()


def collisions(known: DataFrame) -> DataFrame:
    """(kind, surrogate) that more than one entity has, or that are themselves entities of the corpus."""
    shared = known.groupBy("kind", "surrogate").agg(F.count("*").alias("n")).filter("n > 1").select("kind", "surrogate")
    taken = known.select("kind", "surrogate").join(known.select("kind", F.col("entity").alias("surrogate")), ["kind", "surrogate"], "left_semi")
    return shared.union(taken).distinct()


def assigned(found: DataFrame, key: str, stage: Stage) -> DataFrame:
    """(kind, entity, surrogate, turn) of each of found (kind, entity), without collisions."""
    every, by = found.select("kind", F.col("entity").alias("surrogate")), ["kind", "surrogate"]
    spark = found.sparkSession
    first = _built(spark, ("first", key), lambda: candidate(F.col("kind"), F.col("entity"), key))
    tried = found.withColumn("surrogate", first).withColumn("turn", F.lit(0))
    open_, done = found, None
    for turn in range(TURNS):
        free = tried.join(every, by, "left_anti")
        if done is not None:
            free = free.join(done.select(*by), by, "left_anti")
        won = stage.keep(free.groupBy(*by).agg(F.min("entity").alias("entity"), F.min("turn").alias("turn")).select("kind", "entity", "surrogate", "turn"))
        done = won if done is None else done.unionByName(won)
        open_ = stage.keep(open_.join(won.select("kind", "entity"), ["kind", "entity"], "left_anti"))
        if not open_.take(1):
            return done
        if not turn:  # what is left is few; all its turns are worked out at once
            each = open_.withColumn("turn", F.explode(F.sequence(F.lit(1), F.lit(TURNS - 1))))
            later = _built(spark, ("later", key), lambda: candidate(F.col("kind"), F.col("entity"), key, F.col("turn")))
            others = stage.keep(each.withColumn("surrogate", later))
        tried = others.filter(F.col("turn") == turn + 1).join(open_, ["kind", "entity"], "left_semi")
    raise ValueError(f"{open_.count()} entities have no free surrogate of their form after {TURNS} turns, e.g. of the kind {open_.first()['kind']}")


def replace_personal_data(docs: DataFrame, key: str, text: str = "text", check: bool = True) -> DataFrame:
    """docs with surrogates in the text, and their number in n_entities. check=False takes all first candidates as they are."""
    names = docs.columns
    given = docs.select(F.struct(*[F.col(f"`{c}`") for c in names]).alias("whole"), F.col(f"`{text}`").alias("said"))
    others = None
    if check:
        stage = Stage(docs.sparkSession, "entities")
        late = assigned(stage.keep(entities(docs, text)), key, stage).filter("turn > 0")
        if late.take(1):
            late = stage.keep(late.select("kind", "entity", "surrogate"))
            texts = docs.select(row_key(text).alias("row"), F.col(f"`{text}`").alias("said"))
            held = texts.select("row", F.explode(_built(docs.sparkSession, ("found",), lambda: _found(F.col("said"))["ms"])).alias("m")).select("row", F.inline(_pieces(F.col("m")))).distinct()
            each = held.join(late, ["kind", "entity"]).select("row", F.struct(F.concat_ws("|", "kind", "entity").alias("key"), F.col("surrogate").alias("value")).alias("e"))
            maps = each.groupBy("row").agg(F.map_from_entries(F.collect_set("e")).alias("others"))
            given = given.withColumn("row", row_key("said")).join(maps, "row", "left")
            others = F.col("others")

    def rewritten(f: Column) -> Column:
        gaps = F.split(F.col("said"), f["pattern"], -1)
        pieces = F.zip_with(gaps, F.transform(f["ms"], lambda m: _rewritten(m, key, others)), lambda g, s: F.concat(g, F.coalesce(s, F.lit(""))))
        done = F.when(F.size(f["ms"]) > 0, F.array_join(pieces, "")).otherwise(F.col("said"))
        return F.struct(done.alias("text"), F.greatest(F.size(f["ms"]), F.lit(0)).alias("n"))

    made = _built(docs.sparkSession, ("rewritten", key, others is None), lambda: _let(_found(F.col("said")), rewritten))
    out = given.select("whole", made.alias("out"))
    kept = [F.col("out.text").alias(c) if c == text else F.col("whole").getField(c).alias(c) for c in names if c != "n_entities"]
    return out.select(*kept, F.col("out.n").alias("n_entities"))
