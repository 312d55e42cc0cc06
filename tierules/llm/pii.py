"""Format-preserving pseudonyms for validated numbers, dates and addresses in texts; Spark SQL functions only.

A text is split at everything that looks like personal data; each find is validated by its own rule, turned into
digits of a mixed radix, permuted by a keyed Feistel network inside that radix and written back over the original
characters, so separators, length and letter case stay. Validation survives: card numbers keep a right check digit,
account numbers a right checksum, dates stay dates, octets stay below 256. The permutation is keyed and depends on
kind and digits only, so equal values get equal pseudonyms in all documents, however they are punctuated.

Feistel: the digits are two halves. Round i adds to each digit of one half a keystream digit made from SHA-256 of
key, kind, round and the other half, modulo that digit's radix. Undoing the rounds in reverse order subtracts, so
the map is a permutation of the format; `rounds` defaults to 10.

Kinds (tested in this order where shapes overlap):
  email    local part permuted by character class, domain kept
  iban     two letters, two check digits, 11 to 30 letters or digits; checksum mod 97 must be 1 and is made right again
  card     13 to 19 digits, single spaces or dashes allowed, with a right check digit; check digit made right again
  ssn      AAA-GG-SSSS with valid area, group and serial
  phone    +country (area) number or the like, 8 to 15 digits with at least one separator; country code kept; ends
           before an address, a date, an ssn or another number of the form 555 555-5555, which itself ends with its digits
  ipv4     four octets up to 255
  date     YYYY-MM-DD, DD.MM.YYYY or MM/DD/YYYY that exist, 1900 to 2099
All shapes are of bounded length (an address has at most 64 characters before its @ and 126 labels behind it), so a
scan takes time in proportion to its text. Finds that fail validation are searched for the other shapes; what then
still fails stays as it is. Where a number has
no definite end (+49 30 1234 2019) digits that can belong to it are taken as its own, up to 15.

Defined results: a null text stays null, with zero finds. Empty texts stay empty. Repeated rows give repeated
results. An empty table gives an empty table. Other columns pass through.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

ROUNDS = 10
#: the session setting that holds a deployment's key
KEY_SETTING = "spark.tierules.pseudonym.key"
KINDS = ("email", "iban", "card", "ssn", "phone", "ipv4", "date")

# The shapes.
SHAPES = {
    # as long as addresses may be: 64 before the @, labels of 63, 126 of them
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}+@(?:[A-Za-z0-9-]{1,63}+\.){1,126}[A-Za-z]{2,63}",
    "iban": r"(?<![A-Za-z0-9])[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]){11,30}(?![A-Za-z0-9])",
    "ssn": r"(?<![0-9-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9-])",
    "date": r"(?<![0-9./-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}\.[0-9]{2}\.[0-9]{4}|[0-9]{2}/[0-9]{2}/[0-9]{4})(?![0-9/-]|\.[0-9])",
    "ipv4": r"(?<![0-9.])[0-9]{1,3}(?:\.[0-9]{1,3}){3}(?![0-9]|\.[0-9])",
}
#: three, three and four digits, +1 before them or not: such a number has a definite end
_TEN = r"(?<![0-9+(])(?:\+1[ .-]?)?(?:\([0-9]{3}\) ?|[0-9]{3}[ .-])[0-9]{3}[ .-][0-9]{4}(?![0-9]|[.-][0-9])"
#: what a number doesn't run into
_NOT_OTHER = "(?!" + "|".join(SHAPES[k] for k in ("ssn", "date", "ipv4")) + ")"
_NOT_TEN = f"(?!{_TEN})"


def _phone_shapes() -> str:
    """Groups of 2 to 4 digits, 15 digits at most with country and area, by the number of digits in these."""
    group = "(?=[0-9]{2,4}(?![0-9]))"
    first, later = (f"(?:(?:[ .-]{group}{_NOT_OTHER}{other})?[0-9])" for other in ("", _NOT_TEN))
    out = []
    for country in (3, 2, 1, 0):
        for area in (4, 3, 2, 0):
            least, most = (8 if country else 10) - country - area, 15 - country - area
            head = (rf"\+[0-9]{{{country}}}[ .-]?" if country else "") + (rf"\([0-9]{{{area}}}\) ?" if area else "")
            # a number with a country may look like one of ten digits in its middle, but not after its least length
            out.append(f"{head}{group}[0-9]{first if country else later}{{{max(least, 2) - 1}}}{later}{{0,{most - max(least, 2)}}}(?![0-9])")
    return "(?<![0-9+(])(?:" + "|".join(out) + ")"


SHAPES |= {"card": rf"(?<![0-9])[0-9](?:(?:[ -]{_NOT_OTHER}{_NOT_TEN})?[0-9]){{12,18}}(?![0-9])", "phone": f"(?:{_TEN}|{_phone_shapes()})"}
_PHONE = r"(?:\+[0-9]{1,3}[ .-]?)?(?:\([0-9]{2,4}\) ?)?[0-9]{2,4}(?:[ .-][0-9]{2,4})*"


def _any_of(*shapes: str) -> str:
    return "(?=[0-9+(])(?:" + "|".join(f"(?:{p})" for p in shapes) + ")"


_NUMBERS = _any_of(SHAPES["ssn"], SHAPES["date"], SHAPES["ipv4"], _TEN, SHAPES["card"], _phone_shapes())
_NUMBERS_BUT_CARDS = _any_of(SHAPES["ssn"], SHAPES["date"], SHAPES["ipv4"], _TEN, _phone_shapes())
SCAN_NUMBERS = f"{_NUMBERS}|{SHAPES['iban']}"
SCAN = f"{SHAPES['email']}|{SCAN_NUMBERS}"
#: what each number shape contains; texts without it or an @ are not scanned further
GATE = r"[0-9](?:[ ()./-]{0,3}[0-9]){7}|[0-9]\.[0-9]{1,3}\.[0-9]|[A-Z]{2}[0-9]{2}"

FIRST_DAY = "1900-01-01"
DAYS = 73049  # 1900-01-01 to 2099-12-31
DAY_RADIX = (17, 4297)  # their product is DAYS


def session_key(spark: SparkSession) -> str:
    """The key that the session names; without one, a public stand-in that links equal values but protects nothing."""
    return spark.conf.get(KEY_SETTING, "public stand-in")


def _chars(s: Column) -> Column:
    return F.filter(F.split(s, ""), lambda c: c != "")


def _digits(s: Column) -> Column:
    return F.regexp_replace(s, "[^0-9]", "")


def _stream(key: Column, kind: str, i: Column, half: Column) -> Column:
    return F.sha2(F.concat_ws("|", key, F.lit(kind), i.cast("string"), F.array_join(F.transform(half, lambda x: x.cast("string")), ",")), 256)


def let(value: Column, body) -> Column:
    """body(value) with value computed once: a lambda's variable holds a result, a repeated expression doesn't."""
    return F.element_at(F.transform(F.array(value), body), 1)


def feistel(values: Column, radix: Column, key: Column, kind: str, rounds: int = ROUNDS, undo: bool = False) -> Column:
    """Permute arrays of longs below the arrays of their radixes; undo=True is the inverse."""

    def add(half: Column, mods: Column, other: Column, i: Column) -> Column:
        # an 8-digit hexadecimal block a position, eight blocks a digest
        def moved(stream: Column) -> Column:
            def one(x: Column, at: Column) -> Column:
                digest = F.sha2(F.concat_ws("|", stream, F.floor(at / 8).cast("string")), 256)
                word = F.conv(digest.substr((at % 8) * 8 + 1, F.lit(8)), 16, 10).cast("long")
                m = F.element_at(mods, at + 1)
                return F.pmod(x - word, m) if undo else F.pmod(x + word, m)

            return F.transform(half, one)

        return let(_stream(key, kind, i, other), moved)

    def step(acc: Column, i: Column) -> Column:
        left, right = acc["l"], acc["r"]
        even = i % 2 == 0
        return F.struct(
            F.when(even, add(left, acc["ml"], right, i)).otherwise(left).alias("l"),
            F.when(even, right).otherwise(add(right, acc["mr"], left, i)).alias("r"),
            acc["ml"].alias("ml"),
            acc["mr"].alias("mr"),
        )

    order = F.array(*[F.lit(i) for i in (reversed(range(rounds)) if undo else range(rounds))])

    def run(v: Column) -> Column:
        cut = F.floor(F.size(v["x"]) / 2).cast("int")
        rest = F.size(v["x"]) - cut
        one = F.lit(1)
        start = F.struct(
            F.slice(v["x"], one, cut).alias("l"), F.slice(v["x"], cut + 1, rest).alias("r"), F.slice(v["m"], one, cut).alias("ml"), F.slice(v["m"], cut + 1, rest).alias("mr")
        )
        return F.aggregate(order, start, step, lambda acc: F.concat(acc["l"], acc["r"]))

    return let(F.struct(values.alias("x"), radix.alias("m")), run)


def _class_base(c: Column) -> Column:
    """Code point of the first character of c's class (0, A or a)."""
    return F.when(c.rlike("[0-9]"), F.lit(48)).when(c.rlike("[A-Z]"), F.lit(65)).otherwise(F.lit(97))


def _permute_classes(s: Column, key: Column, kind: str, undo: bool = False) -> Column:
    """Permute a string of letters and digits, each character inside its class."""

    def run(chars: Column) -> Column:
        values = F.transform(chars, lambda c: (F.ascii(c) - _class_base(c)).cast("long"))
        radix = F.transform(chars, lambda c: F.when(c.rlike("[0-9]"), F.lit(10)).otherwise(F.lit(26)).cast("long"))
        return F.array_join(F.zip_with(feistel(values, radix, key, kind, undo=undo), chars, lambda v, c: F.chr(v + _class_base(c))), "")

    return let(_chars(s), run)


def _fill(shape: Column, chars: Column, slot: str) -> Column:
    """shape with its characters of class `slot` replaced in order by those of chars."""

    def run(new: Column) -> Column:
        def step(acc: Column, c: Column) -> Column:
            taken = c.rlike(slot)
            return F.struct(F.concat(acc["s"], F.when(taken, new.substr(acc["n"] + 1, F.lit(1))).otherwise(c)).alias("s"), (acc["n"] + F.when(taken, 1).otherwise(0)).alias("n"))

        return F.aggregate(_chars(shape), F.struct(F.lit("").alias("s"), F.lit(0).alias("n")), step, lambda acc: acc["s"])

    return let(chars, run)


def luhn_sum(digits: Column) -> Column:
    """Sum over the digits of a card number, each second one from the right (not the last) doubled."""
    rev = F.transform(_chars(F.reverse(digits)), lambda c, i: F.when(i % 2 == 1, F.element_at(F.array(*[F.lit(v) for v in (0, 2, 4, 6, 8, 1, 3, 5, 7, 9)]), c.cast("int") + 1)).otherwise(c.cast("int")))
    return F.aggregate(rev, F.lit(0), lambda a, x: a + x)


def mod97(s: Column) -> Column:
    """Remainder of an account number (letters as 10 to 35) by 97, its first four characters moved to the end."""
    turned = F.concat(s.substr(F.lit(5), F.length(s)), s.substr(F.lit(1), F.lit(4)))

    def step(acc: Column, c: Column) -> Column:
        letter = c.rlike("[A-Z]")
        v = F.when(letter, F.ascii(c) - 55).otherwise(F.ascii(c) - 48).cast("long")
        return F.pmod(acc * F.when(letter, 100).otherwise(10).cast("long") + v, F.lit(97))

    return F.aggregate(_chars(turned), F.lit(0).cast("long"), step)


def _long_array(*xs: Column) -> Column:
    return F.array(*[x.cast("long") for x in xs])


def kind_of(m: Column) -> Column:
    """The kind of a find, or null where it fails validation."""
    # what stands beyond a find is not seen here, so a phone's bounds are not tested again
    whole = {k: f"^(?:{p})$" for k, p in (SHAPES | {"phone": _PHONE}).items()}
    digits = _digits(m)
    octets = F.split(m, r"\.")
    return (
        F.when(m.rlike(whole["email"]), F.lit("email"))
        .when(m.rlike(whole["iban"]) & (mod97(F.regexp_replace(m, " ", "")) == 1), F.lit("iban"))
        .when(m.rlike(whole["ssn"]), F.when(~m.rlike(r"^(?:000|666|9)|^...-00|0000$"), F.lit("ssn")))
        .when(m.rlike(whole["date"]), F.when(day_number(m).isNotNull(), F.lit("date")))
        .when(m.rlike(whole["ipv4"]), F.when(F.forall(octets, lambda o: o.cast("int") <= 255), F.lit("ipv4")))
        .when(m.rlike(whole["card"]) & (luhn_sum(digits) % 10 == 0) & ~digits.rlike("^0+$"), F.lit("card"))
        .when(m.rlike(whole["phone"]) & (F.length(digits) >= F.when(m.startswith("+"), 8).otherwise(10)) & (F.length(digits) <= 15), F.lit("phone"))
    )


def day_number(m: Column) -> Column:
    """Days since FIRST_DAY of a date in one of the three forms, null if there is no such date."""
    iso = (
        F.when(m.rlike(r"^[0-9]{4}-"), m)
        .when(m.contains("."), F.concat_ws("-", m.substr(7, 4), m.substr(4, 2), m.substr(1, 2)))
        .otherwise(F.concat_ws("-", m.substr(7, 4), m.substr(1, 2), m.substr(4, 2)))
    )
    days = F.datediff(F.try_to_date(iso, "yyyy-MM-dd"), F.lit(FIRST_DAY).cast("date"))
    return F.when((days >= 0) & (days < DAYS), days)


def _date(m: Column, key: Column, undo: bool) -> Column:
    radix = F.array(*[F.lit(r).cast("long") for r in DAY_RADIX])

    def written(day: Column) -> Column:
        return F.when(m.rlike(r"^[0-9]{4}-"), F.date_format(day, "yyyy-MM-dd")).when(m.contains("."), F.date_format(day, "dd.MM.yyyy")).otherwise(F.date_format(day, "MM/dd/yyyy"))

    def run(n: Column) -> Column:
        moved = feistel(_long_array(F.floor(n / DAY_RADIX[1]), n % DAY_RADIX[1]), radix, key, "date", undo=undo)
        return let(moved, lambda out: written(F.date_add(F.lit(FIRST_DAY).cast("date"), (F.element_at(out, 1) * DAY_RADIX[1] + F.element_at(out, 2)).cast("int"))))

    return let(day_number(m), run)


def _email(m: Column, key: Column, undo: bool) -> Column:
    local = F.substring_index(m, "@", 1)
    return F.concat(_fill(local, _permute_classes(F.regexp_replace(local, "[^A-Za-z0-9]", ""), key, "email", undo), "[A-Za-z0-9]"), F.lit("@"), F.substring_index(m, "@", -1))


def _card(m: Column, key: Column, undo: bool) -> Column:
    def closed(body: Column) -> Column:
        return _fill(m, F.concat(body, F.pmod(F.lit(10) - luhn_sum(F.concat(body, F.lit("0"))) % 10, F.lit(10)).cast("string")), "[0-9]")

    digits = _digits(m)
    return let(_permute_classes(digits.substr(F.lit(1), F.length(digits) - 1), key, "card", undo), closed)


def _iban(m: Column, key: Column, undo: bool) -> Column:
    plain = F.regexp_replace(m, " ", "")
    country = m.substr(F.lit(1), F.lit(2))

    def closed(body: Column) -> Column:
        check = F.lpad((F.lit(98) - mod97(F.concat(country, F.lit("00"), body))).cast("string"), 2, "0")
        return _fill(m, F.concat(country, check, body), "[A-Z0-9]")

    return let(_permute_classes(plain.substr(F.lit(5), F.length(plain)), key, "iban", undo), closed)


def _ssn(m: Column, key: Column, undo: bool) -> Column:
    area = m.substr(1, 3).cast("long")
    values = _long_array(area - F.when(area > 666, 2).otherwise(1), m.substr(5, 2).cast("long") - 1, m.substr(8, 4).cast("long") - 1)

    def written(out: Column) -> Column:
        a = F.element_at(out, 1)
        numbers = (a + F.when(a >= 665, 2).otherwise(1), F.element_at(out, 2) + 1, F.element_at(out, 3) + 1)
        return F.concat_ws("-", *[F.lpad(x.cast("string"), w, "0") for x, w in zip(numbers, (3, 2, 4))])

    return let(feistel(values, F.array(*[F.lit(r).cast("long") for r in (898, 99, 9999)]), key, "ssn", undo=undo), written)


def _phone(m: Column, key: Column, undo: bool) -> Column:
    def run(country: Column) -> Column:
        rest = m.substr(F.length(country) + 1, F.length(m))
        return F.concat(country, _fill(rest, _permute_classes(_digits(rest), key, "phone", undo), "[0-9]"))

    return let(F.regexp_extract(m, r"^\+[0-9]{1,3}(?=[ .(-])", 0), run)


def _ipv4(m: Column, key: Column, undo: bool) -> Column:
    octets = F.transform(F.split(m, r"\."), lambda o: o.cast("long"))
    return F.array_join(F.transform(feistel(octets, F.transform(octets, lambda _: F.lit(256).cast("long")), key, "ipv4", undo=undo), lambda v: v.cast("string")), ".")


_BY_KIND = {"email": _email, "iban": _iban, "card": _card, "ssn": _ssn, "phone": _phone, "ipv4": _ipv4, "date": _date}


def pseudonym(m: Column, kind: Column, key: Column, undo: bool = False) -> Column:
    out = None
    for name, f in _BY_KIND.items():
        out = F.when(kind == name, f(m, key, undo)) if out is None else out.when(kind == name, f(m, key, undo))
    return out.otherwise(m)


def pseudonymize(docs: DataFrame, key: str, text_col: str = "text", out_col: str | None = None, found_col: str | None = None, undo: bool = False) -> DataFrame:
    """docs with personal data in text_col replaced; found_col, if named, gets the kinds found, in order.

    undo=True takes pseudonyms back to the values they stand for (with the same key).
    """
    text = F.col(text_col)
    secret = F.lit(key)
    names = (out_col or text_col, found_col)
    held = "_pii_finds"
    while held in docs.columns:
        held += "_"
    mail, numbers = text.contains("@"), text.rlike(GATE)
    finds = F.when(mail, F.regexp_extract_all(text, F.lit(SCAN), F.lit(0))).when(numbers, F.regexp_extract_all(text, F.lit(SCAN_NUMBERS), F.lit(0)))
    pieces = F.when(mail, F.split(text, SCAN, -1)).otherwise(F.split(text, SCAN_NUMBERS, -1))
    def tokens(piece: Column, m: Column) -> Column:
        """A piece and the find behind it, or what the other shapes make of a find that fails."""
        plain = F.lit(None).cast("string")

        def inside(k: Column) -> Column:
            shapes = F.when(m.rlike(f"^(?:{SHAPES['card']})$"), F.lit(_NUMBERS_BUT_CARDS)).otherwise(F.lit(_NUMBERS))
            inner = F.zip_with(F.split(m, shapes, -1), F.regexp_extract_all(m, shapes, F.lit(0)), lambda p, x: F.array(F.struct(p.alias("m"), plain.alias("kind")), F.struct(x.alias("m"), kind_of(x).alias("kind"))))
            return F.when(k.isNotNull() | m.isNull(), F.array(F.struct(m.alias("m"), k.alias("kind")))).otherwise(F.flatten(inner))

        return F.concat(F.array(F.struct(piece.alias("m"), plain.alias("kind"))), let(kind_of(m), inside))

    with_finds = docs.withColumn(held, F.when(F.size(finds) > 0, F.flatten(F.zip_with(pieces, finds, tokens))))
    hits = F.col(held)
    some = F.coalesce(F.exists(hits, lambda h: h["kind"].isNotNull()), F.lit(False))
    replaced = F.transform(hits, lambda h: pseudonym(h["m"], h["kind"], secret, undo))
    out = with_finds.withColumn(names[0], F.when(some, F.array_join(replaced, "")).otherwise(text))
    if found_col:
        out = out.withColumn(found_col, F.coalesce(F.filter(F.transform(hits, lambda h: h["kind"]), lambda k: k.isNotNull()), F.array().cast("array<string>")))
    return out.drop(held)
