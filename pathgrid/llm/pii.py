"""Format-preserving pseudonyms for personal data, in DataFrame operations only.

Payment card numbers (13 to 19 digits with a valid check digit), phone numbers, IPv4 addresses and calendar
dates are found and permuted within their format by an eight-round Feistel network whose rounds are keyed
md5 sums: a card number stays one with a valid check digit and its first digit, a phone number keeps its
country code and punctuation, an address stays an address, a date stays a date from 1900-01-01 to 2099-11-13
(others are left; with slashes the day comes first if it can, else the month). A permutation maps equal values to equal values and different to different ones, so values
stay linked across documents. The local part of a mail address is no number; it becomes a keyed token.

Numbers that fail validation are left alone. Without the key a pseudonym can't be undone; the default key is
for tests. Defined results: null text stays null; text without matches is unchanged, byte for byte; equal
rows stay equal; other columns, whatever their names, are kept; texts of any length and runs of any characters
are scanned in linear time.
"""

from __future__ import annotations

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

#: What may be personal data; in this order. Every repetition is bounded or possessive, and the
#: unbounded ones start only where a run of their characters starts (or where the match before ended), so the
#: scan is linear and uses no stack, however long a run is.
MAIL = r"(?:\G|(?<![A-Za-z0-9._%+-]))[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++"
PHONE = r"\+[0-9]{1,3}[ .-]?\(?[0-9]{2,4}\)?[ .-]?[0-9]{3,4}[ .-]?[0-9]{4}"
DATE = r"[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{2}/[0-9]{2}/[0-9]{4}"
DOTTED = r"(?:\G|(?<![0-9]))[0-9]++(?:\.[0-9]++)++"
CARD = r"[0-9]{4}(?:[ -][0-9]{4}){3}|[0-9]{4}[ -][0-9]{6}[ -][0-9]{5}|(?<![0-9A-Za-z])[0-9]{13,19}(?![0-9A-Za-z])"
ANY = f"{MAIL}|{PHONE}|{DATE}|{DOTTED}|{CARD}"
#: A cheaper pattern that every match that is replaced contains.
HINT = r"@[A-Za-z0-9-]|[0-9][0-9 ./()-]{4,}[0-9]"
ROUNDS, DAY_ROWS, DAY_COLUMNS = 8, 250, 292


def _f(key: str, kind: str, i: str, x: str) -> str:
    """Round function: 48 bits."""
    return f"CAST(conv(substr(md5(concat_ws('|', '{key}', '{kind}', CAST({i} AS STRING), CAST({x} AS STRING))), 1, 12), 16, 10) AS BIGINT)"


def _feistel(key: str, kind: str, left: str, right: str, a: str, b: str) -> str:
    """A permutation of pairs (left below a, right below b): struct<l, r>."""
    return f"""aggregate(sequence(0, {ROUNDS - 1}), named_struct('l', CAST({left} AS BIGINT), 'r', CAST({right} AS BIGINT)),
      (s, i) -> IF(i % 2 = 0, named_struct('l', pmod(s.l + {_f(key, kind, 'i', 's.r')}, {a}), 'r', s.r),
                              named_struct('l', s.l, 'r', pmod(s.r + {_f(key, kind, 'i', 's.l')}, {b}))))"""


def _digits(key: str, kind: str, d: str) -> str:
    """A permutation of digit strings of one length (2 to 30), as text."""
    half = f"(length({d}) div 2)"
    rest = f"(length({d}) - {half})"
    body = _feistel(key, f"{kind}", f"substr({d}, 1, {half})", f"substr({d}, {half} + 1)", f"CAST(pow(10, {half}) AS BIGINT)", f"CAST(pow(10, {rest}) AS BIGINT)")
    return f"transform(array({body}), p -> concat(lpad(CAST(p.l AS STRING), {half}, '0'), lpad(CAST(p.r AS STRING), {rest}, '0')))[0]"


def _luhn_sum(d: str, offset: int) -> str:
    """Sum with every second digit doubled; ``offset`` 0 if the last digit is the check digit, 1 if it is to come."""
    return f"""aggregate(sequence(1, length({d})), 0, (s, i) -> s + IF((length({d}) - i + {offset}) % 2 = 0,
      CAST(substr({d}, i, 1) AS INT), 2 * CAST(substr({d}, i, 1) AS INT) - IF(CAST(substr({d}, i, 1) AS INT) > 4, 9, 0)))"""


def _into(mask: str, digits: str) -> str:
    """The digits put where those of the mask stand."""
    return f"""array_join(transform(sequence(1, length({mask})), i -> IF(substr({mask}, i, 1) BETWEEN '0' AND '9',
      substr({digits}, length(regexp_replace(substr({mask}, 1, i), '[^0-9]', '')), 1), substr({mask}, i, 1))), '')"""


def _bound(name: str, value: str, body: str) -> str:
    """``body`` with ``name`` standing for a value that is computed once."""
    return f"transform(array({value}), {name} -> {body})[0]"


def pseudonym_sql(m: str, key: str) -> str:
    """Spark SQL for the pseudonym of one match; the match itself if it fails validation."""
    only = "regexp_replace(x, '[^0-9]', '')"
    mail = f"concat('u', substr(md5(concat_ws('|', '{key}', 'mail', lower(x))), 1, 12), '@', substring_index(x, '@', -1))"
    phone = _bound("d", only, f"IF(length(d) BETWEEN 10 AND 15, {_bound('n', f'concat(substr(d, 1, length(d) - 9), {_digits(key, 'phone', 'substr(d, length(d) - 8)')})', _into('x', 'n'))}, x)")
    card_new = f"concat(substr(d, 1, 1), {_digits(key, 'card', 'substr(d, 2, length(d) - 2)')})"
    check = f"CAST(pmod(10 - pmod({_luhn_sum('c', 1)}, 10), 10) AS STRING)"
    card_full = _bound("c", card_new, f"concat(c, {check})")
    card = _bound("d", only, f"IF(x RLIKE '^[0-9 -]+$' AND length(d) BETWEEN 13 AND 19 AND pmod({_luhn_sum('d', 0)}, 10) = 0, {_bound('n', card_full, _into('x', 'n'))}, x)")
    part = "CAST(p[{}] AS BIGINT)"
    fours = "(size(p) = 4 AND forall(p, o -> length(o) <= 3 AND CAST(substr(o, 1, 9) AS INT) <= 255))"
    moved = _feistel(key, "ip", f"{part.format(0)} * 256 + {part.format(1)}", f"{part.format(2)} * 256 + {part.format(3)}", "65536", "65536")
    shown = "concat_ws('.', CAST(q.l div 256 AS STRING), CAST(q.l % 256 AS STRING), CAST(q.r div 256 AS STRING), CAST(q.r % 256 AS STRING))"
    dotted = _bound("p", r"split(x, '[.]')", f"IF({fours}, {_bound('q', moved, shown)}, x)")
    day = "datediff(t, DATE'1900-01-01')"
    moved_day = _feistel(key, "date", f"{day} div {DAY_COLUMNS}", f"{day} % {DAY_COLUMNS}", str(DAY_ROWS), str(DAY_COLUMNS))
    out_day = f"date_add(DATE'1900-01-01', CAST(q.l * {DAY_COLUMNS} + q.r AS INT))"

    def date(form: str, other: str = "x") -> str:
        return _bound("t", f"try_to_timestamp(x, '{form}')", f"IF(t IS NULL, {other}, IF({day} BETWEEN 0 AND {DAY_ROWS * DAY_COLUMNS - 1}, {_bound('q', moved_day, f"date_format({out_day}, '{form}')")}, x))")

    choice = f"""CASE WHEN x LIKE '%@%' THEN {mail} WHEN x LIKE '+%' THEN {phone}
      WHEN x RLIKE '^[0-9]{{4}}-[0-9]{{2}}-[0-9]{{2}}$' THEN {date('yyyy-MM-dd')}
      WHEN x RLIKE '^[0-9]{{2}}/' THEN {date('dd/MM/yyyy', date('MM/dd/yyyy'))}
      WHEN x LIKE '%.%' THEN {dotted} ELSE {card} END"""
    return _bound("x", m, choice)


def pseudonymise(docs: DataFrame, key: str = "pseudonym-key-1", column: str = "text") -> DataFrame:
    """The documents with personal data in ``column`` replaced. No shuffle; other columns are untouched."""
    if "'" in key or "\\" in key:
        raise ValueError("the key must not hold quotes or backslashes")
    t = f"`{column}`"
    pattern = ANY.replace("\\", "\\\\")
    new = f"""CASE WHEN {t} RLIKE '{HINT.replace("\\", "\\\\")}' THEN
      array_join(flatten(zip_with(split({t}, '{pattern}'), regexp_extract_all({t}, '{pattern}', 0),
        (gap, m) -> IF(m IS NULL, array(gap), array(gap, {pseudonym_sql('m', key)})))), '') ELSE {t} END"""
    return docs.withColumn(column, F.expr(new))
