"""Surrogate generation for personal data, in DataFrame functions only.

Detection: one pattern for e-mail addresses, IPv4 addresses, payment card numbers (with a valid Luhn digit), social
security and telephone numbers, values assigned to a secret's name, and people's names behind a title or led by a known
given name. What a match stands for is its *entity*: kind and normal form (lower case, or digits only).

Replacement: an entity's stream of pseudo-random bytes is SHA-256 of key, kind, round and normal form. Each occurrence
keeps its own format (letter case, script, punctuation, country prefix, mask of digits) and takes letters and digits from
the stream; cards keep their first digit and get a valid check digit, addresses get octets in range, mail domains keep
their number of labels and end in a reserved name (``example.com``, ``.org`` or ``.net`` if they end so, else
``.example``), titles are kept and given names come from the list of their gender and script. So the
same entity has the same surrogate in every document (coreference), whatever its format there.

Collision checks keep entities distinct: over the table of different entities, in each form that they have, those whose
surrogate another entity has too, or which is an entity of the corpus itself, take the next round until none is left. The
first ``PLAIN`` rounds keep the form; later ones widen it with the round (a mail address gets a host label, a name more
syllables, a secret more letters), so small spaces do not end the rounds. Numbers have fixed forms that cannot be widened: they
take new rounds until a free one is found. Only rows that hold such exceptions are joined with them; a key filter lets all
others through in a narrow pass.

Work grows with a text's length: patterns repeat possessively (an address has up to ``LABELS`` labels, as names in mail
cannot be longer; a match ends there), and an entity's stream is made once for each match.

Edge cases: null text stays null, with no entities; empty and very long texts are handled whole; null ids are kept;
repeated rows give repeated results; an empty table gives an empty result; input columns named like a result column are
replaced. A text's lists of matches are bounded by the text itself.
"""

from __future__ import annotations

from functools import reduce

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from crowdgrid.llm.common import text_batches, with_membership, written

# Titles and given names by gender, and syllables, for Latin and Cyrillic.
TITLES_MALE = ["Mr", "Herr", "Monsieur", "Señor", "Signor", "г-н", "господин"]
TITLES_FEMALE = ["Mrs", "Ms", "Miss", "Frau", "Madame", "Mme", "Mademoiselle", "Señora", "Señorita", "Signora", "г-жа", "госпожа"]
TITLES_OPEN = ["Dr", "Prof", "Dra"]
GIVEN_MALE = ["James", "John", "Robert", "Michael", "William", "David", "Richard", "Joseph", "Thomas", "Charles", "Hans", "Peter", "Klaus", "Jürgen", "Wolfgang", "Pierre", "Jean", "Michel", "Philippe", "Antoine", "José", "Carlos", "Miguel", "Javier", "Alejandro"]
GIVEN_FEMALE = ["Mary", "Patricia", "Jennifer", "Linda", "Elizabeth", "Barbara", "Susan", "Jessica", "Sarah", "Karen", "Ursula", "Monika", "Petra", "Sabine", "Renate", "Marie", "Nathalie", "Isabelle", "Sylvie", "Camille", "María", "Carmen", "Ana", "Isabel", "Lucía"]
CYRILLIC_MALE = ["Александр", "Дмитрий", "Иван", "Сергей", "Николай", "Михаил", "Андрей", "Павел"]
CYRILLIC_FEMALE = ["Анна", "Мария", "Елена", "Ольга", "Наталья", "Татьяна", "Ирина", "Светлана"]
SYLLABLES = ["ba", "den", "fol", "gar", "hin", "jor", "kel", "lam", "mor", "nis", "pol", "ran", "sel", "tor", "vik", "wen"]
CYRILLIC_SYLLABLES = ["ба", "ден", "фол", "гар", "хин", "жор", "кел", "лам", "мор", "нис", "пол", "ран", "сел", "тор", "вик", "зен"]
ALPHABETS = ["abcdefghijklmnopqrstuvwxyz", "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "0123456789", "àâäçèéêëîïñóôöùúûü", "ÀÂÄÇÈÉÊËÎÏÑÓÔÖÙÚÛÜ", "абвгдежзийклмнопрстуфхцчшщэюя", "АБВГДЕЖЗИЙКЛМНОПРСТУФХЦЧШЩЭЮЯ", "αβγδεζηθικλμνξοπρστυφχψω", "ΑΒΓΔΕΖΗΘΙΚΛΜΝΞΟΠΡΣΤΥΦΧΨΩ"]
SECRET_NAMES = ["token", "secret", "password", "passwd", "api_key", "api-key", "apikey", "access_key"]

_OCTET = r"(?:25[0-5]|2[0-4][0-9]|1[0-9]{2}|[1-9]?[0-9])"
_LABEL = r"[\p{L}\p{N}](?:[\p{L}\p{N}\-]{0,61}[\p{L}\p{N}])?"
_NAME = r"\p{Lu}\p{L}++"
LABELS = 127
EMAIL = rf"(?<![\p{{L}}\p{{N}}._%+\-])[\p{{L}}\p{{N}}._%+\-]++@{_LABEL}(?:\.{_LABEL}){{1,{LABELS - 1}}}+"
SECRET = rf"(?<![A-Za-z0-9_/+\-])(?=[A-Za-z0-9_/+\-]{{16}})(?<=(?i:{'|'.join(SECRET_NAMES)})[\"']?\s{{0,3}}[:=]\s{{0,3}}[\"']?)[A-Za-z0-9_/+\-]++"
IP = rf"(?<![\p{{L}}\p{{N}}.]){_OCTET}(?:\.{_OCTET}){{3}}(?!\.?[\p{{L}}\p{{N}}])"
CARD = r"(?<![\p{L}\p{N}])(?:[0-9]{13,19}|[0-9]{4}(?:[ \-][0-9]{4}){2}[ \-][0-9]{1,7}|[0-9]{4}[ \-][0-9]{6}[ \-][0-9]{5})(?![\p{L}\p{N}])"
SSN = r"(?<![\p{L}\p{N}\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![\p{L}\p{N}\-])"
PHONE = r"(?<![\p{L}\p{N}+])(?:\+[0-9]{1,3}[ .\-]?(?:\([0-9]{1,4}\)[ .\-]?)?[0-9]{2,4}(?:[ .\-]?[0-9]{2,4}){1,4}|\([0-9]{2,4}\)[ .\-]?[0-9]{3,4}[ .\-][0-9]{3,4}|[0-9]{3}[.\-][0-9]{3}[.\-][0-9]{4})(?![\p{L}\p{N}])"
NAME = rf"(?<![\p{{L}}\p{{N}}])(?:(?:{'|'.join(TITLES_MALE + TITLES_FEMALE + TITLES_OPEN)})\.? {_NAME}(?: {_NAME})?|(?:{'|'.join(GIVEN_MALE + GIVEN_FEMALE + CYRILLIC_MALE + CYRILLIC_FEMALE)}) {_NAME})"
# Each alternative is led by a test of one character, so most places of a text are passed at once.
_NUMBER = rf"(?=[0-9+(])(?:{IP}|{CARD}|{SSN}|{PHONE})"
_PERSON = rf"(?=[\p{{Lu}}г])(?:{NAME})"
#: By what a text holds: with @, else with digits, else neither. A pattern leaves out only what such a text can't have.
PATTERNS = ("|".join([EMAIL, SECRET, _NUMBER, _PERSON]), "|".join([SECRET, _NUMBER, _PERSON]), "|".join([SECRET, _PERSON]))
PLAIN = 3  # rounds before surrogates are widened


def let(value: Column, body) -> Column:
    """``body`` of a value that is worked out once, where a plain expression would be copied to each place of its use."""
    return F.element_at(F.transform(F.array(value), body), 1)


def _digits(c: Column) -> Column:
    return F.regexp_replace(c, "[^0-9]", "")


def kind_of(m: Column) -> Column:
    """Kind of a match; ``none`` for a number that only looks like a card."""
    return (
        F.when(F.contains(m, F.lit("@")), "email")
        .when(m.rlike(rf"^{_OCTET}(?:\.{_OCTET}){{3}}$"), "ip")
        .when(m.rlike(r"^[0-9][0-9 \-]{11,}[0-9]$") & ~m.rlike(r"^[0-9]{3}-[0-9]{3}-[0-9]{4}$"), F.when(F.call_function("luhn_check", _digits(m)), "card").otherwise("none"))
        .when(m.rlike(r"^[0-9]{3}-[0-9]{2}-[0-9]{4}$"), "ssn")
        .when(m.rlike(r"^[+(]?[0-9][0-9 ().\-]*$") & (F.length(_digits(m)) >= 8), "phone")
        .when(m.rlike(r"^[A-Za-z0-9_/+\-]{16,}$"), "secret")
        .when(m.rlike(r"^\P{N}+$"), "name")
        .otherwise("none")
    )


def normal_of(m: Column, kind: Column) -> Column:
    """Normal form: digits for numbers (a telephone number's last ten), else lower case; names without title."""
    title = rf"^(?:{'|'.join(TITLES_MALE + TITLES_FEMALE + TITLES_OPEN)})\.? "
    return (
        F.when(kind.isin("card", "ssn"), _digits(m))
        .when(kind == "phone", F.right(_digits(m), F.lit(10)))
        .when(kind == "name", F.lower(F.regexp_replace(m, title, "")))
        .otherwise(F.lower(m))
    )


def stream_of(kind: Column, normal: Column, turn: Column, key: str) -> Column:
    """128 pseudo-random bytes of an entity, as hex."""
    seed = F.concat_ws("|", F.lit(key), kind, turn.cast("string"), normal)
    return F.concat(*[F.sha2(F.concat(F.lit(f"{k}|"), seed), 256) for k in range(4)])


def _byte(stream: Column, i: Column) -> Column:
    return F.conv(F.substring(stream, F.pmod(i, F.lit(128)) * 2 + 1, F.lit(2)), 16, 10).cast("int")


def _pick(alphabet: str, n: Column) -> Column:
    return F.substring(F.lit(alphabet), F.pmod(n, F.lit(len(alphabet))) + 1, F.lit(1))


def _recast(text: Column, stream: Column, from_end: bool = False) -> Column:
    """Each letter and digit by another of its own alphabet (of the Latin one, in scripts without a table); byte numbers count places, from the end if asked."""

    def cast(t: Column) -> Column:
        def other(c: Column, i: Column) -> Column:
            b = _byte(stream, (t["n"] - 1 - i if from_end else i).cast("int"))
            out = reduce(lambda got, a: got.when(F.contains(F.lit(a), c), _pick(a, b)), ALPHABETS[1:], F.when(F.contains(F.lit(ALPHABETS[0]), c), _pick(ALPHABETS[0], b)))
            return out.when(c.rlike(r"^\p{Lu}$"), _pick(ALPHABETS[1], b)).when(c.rlike(r"^\p{L}$"), _pick(ALPHABETS[0], b)).when(c.rlike(r"^\p{N}$"), _pick(ALPHABETS[2], b)).otherwise(c)

        return F.array_join(F.transform(F.split(t["t"], ""), other), "")

    return let(F.struct(text.alias("t"), F.length(text).alias("n")), cast)


def _numbered(text: Column, digits: Column) -> Column:
    """Put ``digits`` in place of the last digits of ``text``, which keeps its punctuation and the digits before them."""
    plain = _digits(text)
    whole = F.concat(F.substring(plain, F.lit(1), F.greatest(F.length(plain) - F.length(digits), F.lit(0))), digits)

    def put(whole: Column) -> Column:
        def step(acc: Column, c: Column) -> Column:
            number = c.rlike("^[0-9]$")
            return F.struct(F.concat(acc["out"], F.when(number, F.substring(whole, acc["at"], F.lit(1))).otherwise(c)).alias("out"), (acc["at"] + number.cast("int")).alias("at"))

        return F.aggregate(F.split(text, ""), F.struct(F.lit("").alias("out"), F.lit(1).alias("at")), step, lambda acc: acc["out"])

    return let(whole, put)


def _stream_digits(stream: Column, n: Column, first: Column | None = None) -> Column:
    made = F.array_join(F.transform(F.sequence(F.lit(0), F.greatest(n - 1, F.lit(0))), lambda i: _pick("0123456789", _byte(stream, i))), "")
    return made if first is None else F.concat(first, F.substring(made, F.lit(2), n - 1))


def _wider(stream: Column, turn: Column, items: list[str]) -> Column:
    """Nothing in the plain rounds, then two items more for each round, from the end of the stream."""
    values = F.array(*map(F.lit, items))
    more = F.transform(F.sequence(F.lit(1), F.greatest(turn - PLAIN + 1, F.lit(1)) * 2), lambda i: F.element_at(values, F.pmod(_byte(stream, F.lit(128) - i), F.lit(len(items))) + 1))
    return F.when(turn >= PLAIN, F.array_join(more, "")).otherwise("")


def _name(m: Column, stream: Column, turn: Column) -> Column:
    """Title kept; given name by gender and script, surname of four syllables or, in later rounds, more."""
    title = F.regexp_extract(m, rf"^(?:{'|'.join(TITLES_MALE + TITLES_FEMALE + TITLES_OPEN)})\.? ", 0)
    words = F.split(F.substring(m, F.length(title) + 1, F.length(m)), " ")
    bare = F.regexp_replace(title, r"[. ]", "")
    cyrillic = F.element_at(words, -1).rlike(r"\p{IsCyrillic}")
    female = bare.isin(TITLES_FEMALE) | F.element_at(words, 1).isin(GIVEN_FEMALE + CYRILLIC_FEMALE)
    male = bare.isin(TITLES_MALE) | F.element_at(words, 1).isin(GIVEN_MALE + CYRILLIC_MALE)
    female = F.when(female, True).when(male, False).otherwise(_byte(stream, F.lit(9)) % 2 == 0)

    def item(values: list[str], at: int) -> Column:
        return F.element_at(F.array(*map(F.lit, values)), F.pmod(_byte(stream, F.lit(at)), F.lit(len(values))) + 1)

    given = F.when(female, F.when(cyrillic, item(CYRILLIC_FEMALE, 0)).otherwise(item(GIVEN_FEMALE, 0))).otherwise(F.when(cyrillic, item(CYRILLIC_MALE, 0)).otherwise(item(GIVEN_MALE, 0)))
    parts = F.when(cyrillic, F.concat(*[item(CYRILLIC_SYLLABLES, k) for k in (1, 2, 3, 4)])).otherwise(F.concat(*[item(SYLLABLES, k) for k in (1, 2, 3, 4)]))
    parts = F.concat(parts, F.when(cyrillic, _wider(stream, turn, CYRILLIC_SYLLABLES)).otherwise(_wider(stream, turn, SYLLABLES)))
    surname = F.initcap(parts)
    return F.concat(title, F.when(F.size(words) > 1, F.concat(given, F.lit(" "), surname)).otherwise(surname))


def _address(m: Column, s: Column, turn: Column) -> Column:
    """A mail address: each part recast, at a reserved domain with as many labels (one more in later rounds)."""
    host = F.substring_index(m, "@", -1)
    label = _wider(s, turn, SYLLABLES)

    def domain(h: Column) -> Column:
        small, last = h["small"], F.element_at(h["labels"], -1)
        plain = F.lower(last).isin("com", "org", "net")
        kept = F.slice(h["labels"], F.lit(1), F.size(h["labels"]) - F.when(plain, 2).otherwise(1))
        reserved = F.when(small, "example").otherwise("EXAMPLE")
        more = F.when(turn < PLAIN, F.array().cast("array<string>")).otherwise(F.array(F.when(small, label).otherwise(F.upper(label))))
        end = F.when(plain, F.array(reserved, last)).otherwise(F.array(reserved))
        return F.array_join(F.concat(more, F.transform(kept, lambda x: _recast(x, s, True)), end), ".")

    at = let(F.struct(F.split(host, r"\.").alias("labels"), host.rlike(r"\p{Ll}").alias("small")), domain)
    return F.concat(_recast(F.substring_index(m, "@", 1), s), F.lit("@"), at)


def _card(m: Column, s: Column) -> Column:
    """A card number: first digit kept, valid check digit."""
    head = _stream_digits(s, F.length(_digits(m)) - 1, F.left(_digits(m), F.lit(1)))
    check = lambda h: F.element_at(F.filter(F.transform(F.sequence(F.lit(0), F.lit(9)), lambda d: F.concat(h, d.cast("string"))), lambda x: F.call_function("luhn_check", x)), 1)
    return _numbered(m, let(head, check))


def _secret(m: Column, s: Column, turn: Column) -> Column:
    """A secret: hexadecimal digits stay such, in their case."""
    hexed = F.array_join(F.transform(F.split(m, ""), lambda c, i: F.when(c.rlike("^[0-9A-Fa-f]$"), _pick("0123456789abcdef", _byte(s, i))).otherwise(c)), "")
    return F.when(m.rlike("^[0-9A-F]+$"), F.upper(hexed)).when(m.rlike("^[0-9a-f]+$"), hexed).otherwise(F.concat(_recast(m, s), _wider(s, turn, list("abcdefghijklmnop"))))


def surrogate(m: Column, kind: Column, normal: Column, turn: Column, key: str) -> Column:
    """What stands in place of a match. The entity's stream is made once."""

    def made(x: Column) -> Column:
        m, kind, turn, s = (x[c] for c in ("m", "kind", "turn", "s"))
        octets = F.array_join(F.array(*[(_byte(s, F.lit(2 * k)) % 223 + 1).cast("string") for k in range(4)]), ".")
        return (
            F.when(kind == "email", _address(m, s, turn))
            .when(kind == "ip", octets)
            .when(kind == "card", _card(m, s))
            .when(kind == "ssn", _numbered(m, _stream_digits(s, F.lit(9))))
            .when(kind == "phone", _numbered(m, _stream_digits(s, F.least(F.length(_digits(m)), F.lit(10)))))
            .when(kind == "secret", _secret(m, s, turn))
            .otherwise(_name(m, s, turn))
        )

    whole = F.struct(m.alias("m"), kind.alias("kind"), turn.alias("turn"), stream_of(kind, normal, turn, key).alias("s"))
    return F.when(kind == "none", m).otherwise(let(whole, made))


def _by_content(text: Column, made) -> Column:
    """``made(pattern)`` for the pattern that the text needs; only that one is evaluated."""
    full, numbers, words = (made(p) for p in PATTERNS)
    return F.when(F.contains(text, F.lit("@")), full).when(text.rlike("[0-9]"), numbers).otherwise(words)


def matches_of(text: Column) -> Column:
    """Matches in order: array of struct(m, kind, normal)."""
    found = F.coalesce(_by_content(text, lambda p: F.regexp_extract_all(text, F.lit(p), F.lit(0))), F.array().cast("array<string>"))
    kinds = F.transform(found, lambda m: F.struct(m.alias("m"), kind_of(m).alias("kind")))
    return F.transform(kinds, lambda x: F.struct(x["m"].alias("m"), x["kind"].alias("kind"), normal_of(x["m"], x["kind"]).alias("normal")))


def occurrences_of(docs: DataFrame, text_col: str, row: Column) -> DataFrame:
    """``row, kind, normal, m``: the different matches of each row."""
    each = docs.select(row.alias("row"), F.explode(matches_of(F.col(text_col))).alias("e")).where("e.kind <> 'none'")
    return each.select("row", "e.kind", "e.normal", "e.m").distinct()


def exceptions_of(entities: DataFrame, key: str) -> DataFrame:
    """Entities that need a later round: ``kind, normal, turn`` (turn > 0), from ``kind, normal, m`` in each form ``m``.

    Of entities with one surrogate, that of the least round and normal form keeps it.
    """
    spread = int(entities.sparkSession.conf.get("spark.sql.shuffle.partitions"))
    turns = entities.withColumn("turn", F.lit(0))
    known = entities.select("kind", F.col("normal").alias("s")).distinct()
    while True:
        dealt = turns.repartition(spread, "kind", "normal")  # by number: an entity table is small in bytes, but a surrogate takes long
        made = dealt.withColumn("s", surrogate(F.col("m"), F.col("kind"), F.col("normal"), F.col("turn"), key))
        made = written(made.withColumn("s", normal_of(F.col("s"), F.col("kind"))), "surrogates")
        shared = made.groupBy("kind", "s").agg(F.min(F.struct("turn", "normal")).alias("first"), F.min("normal").alias("lo"), F.max("normal").alias("hi")).where("lo <> hi").select("kind", "s", F.col("first.normal").alias("owner"))
        again = made.join(shared, ["kind", "s"]).where("normal <> owner").select("kind", "normal")
        again = again.unionByName(made.join(known, ["kind", "s"], "left_semi").select("kind", "normal")).distinct()
        again = written(again.withColumn("again", F.lit(1)), "collisions")
        if again.isEmpty():
            return made.where("turn > 0").select("kind", "normal", "turn").distinct()
        turns = made.drop("s").join(again, ["kind", "normal"], "left").withColumn("turn", F.col("turn") + F.coalesce("again", F.lit(0))).drop("again")


def pseudonymize(docs: DataFrame, key: str, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Replace ``text_col`` and append ``n_entities`` and ``kinds`` (sorted, different)."""
    text_batches(docs.sparkSession)
    carried = [c for c in docs.columns if c.lower() not in ("n_entities", "kinds")]
    docs = docs.select(*carried)
    row = F.struct(F.col(id_col).alias("id"), F.xxhash64(F.col(text_col)).alias("h"))
    seen = written(occurrences_of(docs, text_col, row), "occurrences")
    odd = written(exceptions_of(seen.select("kind", "normal", "m").distinct(), key), "exceptions")
    if odd.isEmpty():
        return _replaced(docs, key, text_col, carried, lambda e: F.lit(0))
    # Rows with an exception get a map of rounds; the join is by the row's id and text hash, and other rows pass by it.
    held = seen.join(odd, ["kind", "normal"]).select("row", "kind", "normal", "turn").distinct()
    maps = written(held.groupBy(F.col("row").alias("_row")).agg(F.map_from_entries(F.collect_list(F.struct(F.concat_ws("|", "kind", "normal"), "turn"))).alias("_turns")), "rounds")
    marked = with_membership(docs.withColumn("_row", row), maps.select("_row"), "_row", "_odd")
    joined = marked.where("_odd").join(maps, "_row", "left")
    later = lambda e: F.coalesce(F.try_element_at(F.col("_turns"), F.concat_ws("|", e["kind"], e["normal"])), F.lit(0))
    return _replaced(marked.where("not _odd"), key, text_col, carried, lambda e: F.lit(0)).unionByName(_replaced(joined, key, text_col, carried, later))


def _replaced(found: DataFrame, key: str, text_col: str, carried: list[str], turn) -> DataFrame:
    """The columns ``carried`` with the new text, and ``n_entities`` and ``kinds``; ``turn`` gives an entity's round."""
    text = F.col(text_col)

    def rewritten(e: Column) -> Column:
        """New text, number and kinds from a text's matches, which are found once for all three."""
        put = F.transform(e, lambda x: surrogate(x["m"], x["kind"], x["normal"], turn(x), key))
        gaps = _by_content(text, lambda p: F.split(text, p, -1))
        whole = F.array_join(F.flatten(F.zip_with(gaps, F.array_append(put, F.lit("")), lambda g, s: F.array(g, s))), "")
        real = F.filter(e, lambda x: x["kind"] != "none")
        kinds = F.array_sort(F.array_distinct(F.transform(real, lambda x: x["kind"])))
        return F.struct(F.when(F.size(real) > 0, whole).otherwise(text).alias("text"), F.size(real).cast("long").alias("n"), kinds.alias("kinds"))

    done = found.withColumn("_r", F.element_at(F.transform(F.array(matches_of(text)), rewritten), 1))
    return done.select(*[F.col("_r.text").alias(c) if c == text_col else F.col(c) for c in carried], F.col("_r.n").alias("n_entities"), F.col("_r.kinds").alias("kinds"))
