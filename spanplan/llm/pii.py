"""PII: format-preserving pseudonyms, in DataFrame expressions only.

Personal values are found by one pattern and checked (Luhn sums, calendar dates, octets, area numbers). Numbers
and dates are permuted by a keyed Feistel network over exactly the set of values of their format, so a
pseudonym is valid wherever the value was, equal values stay equal across documents, and different ones stay
different. Addresses and secrets get keyed digests.
"""

from __future__ import annotations

import warnings

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from .common import table

#: The setting that holds the key of the registered queries, and the key of demonstrations, which protects nothing.
KEY_SETTING, DEMO_KEY = "spark.spanplan.pii.key", "demonstration"
ROUNDS = 8
KINDS = ("email", "secret", "date", "ip", "ssn", "phone", "card")

_EMAIL = r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]{1,64}@(?:[A-Za-z0-9-]{1,63}\.){1,8}[A-Za-z]{2,24}"
_SECRET = r"\bAKIA[0-9A-Z]{16}\b|\b(?i:password|passwd|pwd|token|secret|api_?key)\s{0,3}[=:]\s{0,3}\"?[A-Za-z0-9+/_-]{8,}+\"?"
_DATE = r"(?<![\w./-])(?:\d{4}-\d{2}-\d{2}|\d{2}/\d{2}/\d{4}|\d{2}\.\d{2}\.\d{4})(?![\w/-]|\.\d)"
_OCTET = r"(?:25[0-5]|2[0-4]\d|1\d\d|[1-9]?\d)"
_IP = rf"(?<![\w.]){_OCTET}(?:\.{_OCTET}){{3}}(?![\w]|\.\d)"
_SSN = r"(?<![\w-])\d{3}-\d{2}-\d{4}(?![\w-])"
_PHONE = r"(?<![\w+])\+\d{1,3}[ .-]?(?:\(\d{2,4}\)|\d{2,4})(?:[ .-]?\d{2,4}){2,3}(?!\w)|(?<!\w)\(\d{3}\) ?\d{3}-\d{4}(?!\w)|(?<![\w-])\d{3}-\d{3}-\d{4}(?![\w-])"
#: A whole run of digit groups, up to where another kind of value begins: cards are looked for inside it. Groups are
#: possessive, so runs of any length take no stack.
_CARD = rf"(?<![\w-])(?=\d(?:[ -]?\d){{12}})\d++(?!\w|-(?!\d))(?:[ -](?!{'|'.join((_EMAIL, _DATE, _IP, _SSN, _PHONE))})\d++(?!\w|-(?!\d)))*+"
PATTERN = "|".join((_EMAIL, _SECRET, _DATE, _IP, _SSN, _PHONE, _CARD))
#: A text without any of these characters or words holds nothing that PATTERN finds.
QUICK = r"[0-9@]|AKIA[A-Z]|(?i:password|passwd|pwd|token|secret|api_?key)\s{0,3}[=:]"


def _sql(text: str) -> str:
    return "'" + text.replace("\\", "\\\\").replace("'", "\\'") + "'"


KIND = rf"""CASE WHEN h RLIKE '^AKIA|[=:]' THEN 'secret' WHEN contains(h, '@') THEN 'email'
  WHEN h RLIKE {_sql(r'^(\d{4}-\d{2}-\d{2}|\d{2}[/.]\d{2}[/.]\d{4})$')} THEN 'date'
  WHEN h RLIKE {_sql(r'^\d{1,3}(\.\d{1,3}){3}$')} THEN 'ip'
  WHEN h RLIKE {_sql(r'^\d{3}-\d{2}-\d{4}$')} THEN 'ssn'
  WHEN h RLIKE {_sql(r'^[+(]|^\d{3}-\d{3}-\d{4}$')} THEN 'phone' ELSE 'card' END"""


def permuted(x: str, left: str, right: str, key: str, domain: str) -> str:
    """SQL for a keyed permutation of 0 .. left * right - 1 applied to x (Feistel rounds over the two factors)."""

    def noise(side: str, value: str, modulus: str) -> str:
        digest = f"sha2(concat_ws('|', {key}, {domain}, '{side}', i, {left}, {right}, {value}), 256)"
        return f"pmod(cast(conv(substr({digest}, 1, 15), 16, 10) AS bigint), {modulus})"

    step = f"(s.l + {noise('l', 's.r', left)}) % {left}"
    return f"""aggregate(sequence(1, {ROUNDS}), named_struct('l', ({x}) DIV ({right}), 'r', ({x}) % ({right})),
      (s, i) -> named_struct('l', {step}, 'r', (s.r + {noise('r', step, right)}) % {right}), s -> s.l * ({right}) + s.r)"""


def permuted_digits(d: str, key: str, domain: str) -> str:
    """SQL: a string of 2 to 18 digits to another of that length."""
    left = f"cast(rpad('1', length({d}) DIV 2 + 1, '0') AS bigint)"
    right = f"cast(rpad('1', length({d}) - length({d}) DIV 2 + 1, '0') AS bigint)"
    return f"lpad(cast({permuted(f'cast({d} AS bigint)', left, right, key, domain)} AS string), length({d}), '0')"


def refilled(h: str, d: str) -> str:
    """SQL: h with its digits replaced, in order, by those of d."""
    before = f"length(regexp_replace(substr({h}, 1, j), '[^0-9]', ''))"
    return f"array_join(transform(sequence(1, length({h})), j -> CASE WHEN substr({h}, j, 1) BETWEEN '0' AND '9' THEN substr({d}, {before}, 1) ELSE substr({h}, j, 1) END), '')"


def luhn_sum(d: str, skip: int) -> str:
    """SQL: the Luhn sum of d, where `skip` (0 or 1) digits are missing at its end."""
    digit = f"cast(substr({d}, length({d}) + 1 - k, 1) AS int)"
    doubled = f"(k + {skip}) % 2 = 0"
    return f"aggregate(sequence(1, length({d})), 0L, (t, k) -> t + CASE WHEN {doubled} THEN ({digit} * 2) DIV 10 + ({digit} * 2) % 10 ELSE {digit} END)"


_DIGITS = "regexp_replace(h, '[^0-9]', '')"
#: Days from 1900-01-01 to 2099-12-31, 17 * 4297 in number; days after the 12th of a month from 1900 to 2100, 10 * 4447.
_FIRST_DAY, _DAYS, _LATE_DAYS = "DATE'1900-01-01'", (17, 4297), (10, 4447)


def _date(key: str) -> str:
    """Each shape is permuted over just the strings that are read by it: a slashed date is day first where it can be."""

    def in_format(pattern: str, shape: str) -> str:
        day = f"datediff(cast(try_to_timestamp(h, '{pattern}') AS date), {_FIRST_DAY})"
        new = permuted("x.day", str(_DAYS[0]), str(_DAYS[1]), key, "'date'")
        given = f"transform(array(named_struct('day', cast({day} AS bigint))), x -> date_format(date_add({_FIRST_DAY}, cast({new} AS int)), '{pattern}'))[0]"
        return f"WHEN h RLIKE {_sql(shape)} AND {day} BETWEEN 0 AND {_DAYS[0] * _DAYS[1] - 1} THEN {given}"

    # month first: the n-th of the days after the 12th. A month has 16 to 19 of them, and `before` counts those of earlier months
    day = "cast(try_to_timestamp(h, 'MM/dd/yyyy') AS date)"
    n = f"datediff({day}, {_FIRST_DAY}) - 12 * ((year({day}) - 1900) * 12 + month({day}) - 1) - 12"
    new = permuted("x.n", str(_LATE_DAYS[0]), str(_LATE_DAYS[1]), key, "'late date'")

    def before(m: str) -> str:
        return f"(datediff(add_months({_FIRST_DAY}, {m}), {_FIRST_DAY}) - 12 * ({m}))"

    month = f"filter(sequence(greatest(0, cast(v DIV 19 AS int)), least(2411, cast(v DIV 18 + 12 AS int))), m -> {before('m')} <= v AND {before('m + 1')} > v)[0]"
    shown = f"transform(array({month}), m -> date_format(date_add(add_months({_FIRST_DAY}, m), cast(12 + v - {before('m')} AS int)), 'MM/dd/yyyy'))[0]"
    late = f"transform(transform(array(named_struct('n', cast({n} AS bigint))), x -> {new}), v -> {shown})[0]"
    return f"""CASE {in_format('yyyy-MM-dd', '^[0-9]{4}-')} {in_format('dd/MM/yyyy', '^[0-9]{2}/(0[1-9]|1[0-2])/')}
      WHEN h RLIKE '^[0-9]{{2}}/(1[3-9]|[23][0-9])/' AND {n} BETWEEN 0 AND {_LATE_DAYS[0] * _LATE_DAYS[1] - 1} THEN {late}
      {in_format('dd.MM.yyyy', '[.]')} ELSE h END"""


def _ip(key: str) -> str:
    whole = "aggregate(split(h, '[.]'), 0L, (t, o) -> t * 256 + cast(o AS bigint))"
    new = permuted("x.ip", "65536L", "65536L", key, "'ip'")
    return f"""transform(transform(array(named_struct('ip', {whole})), x -> {new}), v ->
      concat_ws('.', shiftright(v, 24), shiftright(v, 16) & 255, shiftright(v, 8) & 255, v & 255))[0]"""


def _ssn(key: str) -> str:
    """Areas 1 to 899 without 666, groups 1 to 99, serials 1 to 9999."""
    area, group, serial = "cast(substr(h, 1, 3) AS bigint)", "cast(substr(h, 5, 2) AS bigint)", "cast(substr(h, 8, 4) AS bigint)"
    valid = f"{area} BETWEEN 1 AND 899 AND {area} <> 666 AND {group} > 0 AND {serial} > 0"
    x = f"(({area} - IF({area} > 666, 2, 1)) * 99 + {group} - 1) * 9999 + {serial} - 1"
    new = permuted("x.n", "88902L", "9999L", key, "'ssn'")
    shown = "transform(array(v DIV 989901), a -> lpad(a + IF(a >= 665, 2, 1), 3, '0'))[0]"
    return f"""CASE WHEN {valid} THEN transform(transform(array(named_struct('n', {x})), x -> {new}), v ->
      concat_ws('-', {shown}, lpad((v DIV 9999) % 99 + 1, 2, '0'), lpad(v % 9999 + 1, 4, '0')))[0] ELSE h END"""


def _phone(key: str) -> str:
    """The first two digits (country, or the area's first) stay."""
    new = f"concat(substr(d, 1, 2), {permuted_digits('substr(d, 3)', key, _sql('phone'))})"
    return f"transform(transform(array({_DIGITS}), d -> {new}), d -> {refilled('h', 'd')})[0]"


def _card(key: str) -> str:
    """Luhn numbers only, none beginning with 0: the first digit stays, the middle is permuted, the check digit follows."""
    head = f"concat(substr(d, 1, 1), {permuted_digits('substr(d, 2, length(d) - 2)', key, _sql('card'))})"
    full = f"concat(d, cast((10 - {luhn_sum('d', 1)} % 10) % 10 AS string))"
    valid = f"transform(array({_DIGITS}), d -> {luhn_sum('d', 0)} % 10 = 0 AND d NOT LIKE '0%')[0]"
    return f"CASE WHEN {valid} THEN transform(transform(transform(array({_DIGITS}), d -> {head}), d -> {full}), d -> {refilled('h', 'd')})[0] ELSE h END"


#: Digit groups of h, each with the separator behind it.
_GROUPS = "regexp_extract_all(h, '[0-9]+[ -]?', 0)"
#: Where in h cards stand, as first and last group (a, z): neighbours of 13 to 19 digits that pass Luhn, none overlapping.
#: First digits 3 to 6 go first, then what begins sooner, then what is longer.
CARDS_AT = f"""transform(transform(array(split(h, '[ -]')),
    g -> flatten(transform(sequence(1, size(g)), i -> filter(
      transform(sequence(least(19, size(g) - i + 1), 1, -1), m -> named_struct('a', i, 'z', i + m - 1, 'd', array_join(slice(g, i, m), ''))),
      c -> length(c.d) BETWEEN 13 AND 19 AND c.d NOT LIKE '0%' AND {luhn_sum('c.d', 0)} % 10 = 0)))),
    f -> array_sort(aggregate(concat(filter(f, c -> c.d RLIKE '^[3-6]'), filter(f, c -> NOT c.d RLIKE '^[3-6]')), cast(array() AS array<struct<a: int, z: int>>),
      (p, c) -> IF(exists(p, o -> o.a <= c.z AND o.z >= c.a), p, concat(p, array(named_struct('a', c.a, 'z', c.z)))))))[0]"""


def _cards(key: str) -> str:
    """A run of digits with the cards of `at` replaced and all else as it was."""
    new = f"transform(array(array_join(slice(g, c.a, c.z - c.a + 1), '')), h -> {_card(key)})[0]"
    return f"""transform(array({_GROUPS}), g -> aggregate(at, named_struct('p', 1, 'o', ''),
      (s, c) -> named_struct('p', c.z + 1, 'o', concat(s.o, array_join(slice(g, s.p, c.a - s.p), ''), {new})),
      s -> concat(s.o, array_join(slice(g, s.p, size(g)), ''))))[0]"""


def _secret(key: str) -> str:
    name = "regexp_extract(h, '^(AKIA|[A-Za-z_]+\\\\s*[=:]\\\\s*\"?)', 1)"
    body = "regexp_replace(substr(h, length(n) + 1), '\"$', '')"
    noise = f"concat(sha2(concat_ws('|', {key}, 'secret', b), 256), sha2(concat_ws('|', {key}, 'more', b), 512))"
    noise = f"substr(repeat({noise}, cast(length(b) DIV 192 + 1 AS int)), 1, length(b))"
    cased = f"CASE WHEN n = 'AKIA' THEN upper({noise}) ELSE {noise} END"
    return f"transform(array({name}), n -> concat(n, transform(array({body}), b -> {cased})[0], IF(h LIKE '%\"', '\"', '')))[0]"


def pseudonym(key: str) -> str:
    """SQL of a hit's pseudonym, by kind and, for digit runs, the places of cards (at); what fails its check stays as it is."""
    k = _sql(key)
    email = f"concat('u', substr(sha2(concat_ws('|', {k}, 'email', lower(h)), 256), 1, 16), '@pseudonym.invalid')"
    return f"""CASE kind WHEN 'secret' THEN {_secret(k)} WHEN 'email' THEN {email} WHEN 'date' THEN {_date(k)}
      WHEN 'ip' THEN {_ip(k)} WHEN 'ssn' THEN {_ssn(k)} WHEN 'phone' THEN {_phone(k)} ELSE {_cards(k)} END"""


def pseudonymise(docs: DataFrame, key: str, text: str = "text") -> DataFrame:
    """docs with the text's personal values replaced, and pii_counts: how many of each kind were.

    All rows and other columns stay; null texts stay null with no counts, texts without findings stay as they
    are. Values that fail their check (Luhn, calendar, areas) stay. The same key gives the same pseudonyms, and an empty
    one raises ValueError. No rows give no rows.
    """
    if not key:
        raise ValueError("pseudonyms need a key")
    names = [c for c in docs.columns if c not in ("_hits", "_new", "pii_counts")]
    hits = F.when(F.col(text).rlike(QUICK), F.regexp_extract_all(text, F.lit(PATTERN), F.lit(0))).otherwise(F.array().cast("array<string>"))
    found = docs.select(*names, hits.alias("_hits"))
    new: Column = F.expr(f"""transform(_hits, h -> transform(transform(array({KIND}), kind -> named_struct('kind', kind, 'at', IF(kind = 'card', {CARDS_AT}, NULL))),
      v -> transform(array(v.kind), kind -> transform(array(v.at), at -> named_struct('kind', kind, 'h', h, 'n', coalesce(size(at), 1), 'to', {pseudonym(key)}))[0])[0])[0])""")
    found = found.withColumn("_new", F.when(F.size("_hits") > 0, new))
    joined = F.expr(f"array_join(flatten(zip_with(split({text}, {_sql(PATTERN)}, -1), _new, (p, x) -> array(p, coalesce(x.to, '')))), '')")
    counts = F.map_from_arrays(F.array(*map(F.lit, KINDS)), F.expr("array(" + ", ".join(f"aggregate(filter(coalesce(_new, array()), x -> x.kind = '{k}' AND x.h <> x.to), 0, (t, x) -> t + x.n)" for k in KINDS) + ")"))
    out = found.withColumn("pii_counts", counts).withColumn(text, F.when(F.size("_hits") > 0, joined).otherwise(F.col(text)))
    return out.select(*names, "pii_counts")


def key_of(spark: SparkSession) -> str:
    """The key that the session's settings name; the demonstration key, with a warning, where they name none."""
    key = spark.conf.get(KEY_SETTING, None)
    if not key:
        warnings.warn(f"{KEY_SETTING} is not set: pseudonyms are made with the public demonstration key", stacklevel=2)
    return key or DEMO_KEY


def op6_pii(spark: SparkSession, sf_dir: str) -> DataFrame:
    """pseudonymise() over documents (doc_id, text, pii_counts); hard rows as there."""
    return pseudonymise(table(spark, sf_dir, "documents").select("doc_id", "text"), key_of(spark))
