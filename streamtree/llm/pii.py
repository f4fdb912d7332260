"""PII: format-preserving pseudonyms by a keyed Feistel network, in SQL expressions alone.

Personal strings are found by one pattern, told apart by their form, and validated; each valid one is replaced by another
valid one of the same format, and an invalid one is left as it is. A number's value is a pair of halves, and rounds
add to one half, modulo its size, a keyed hash of the other: a permutation of the format's values, so equal values stay
linked across documents and different ones stay apart. Punctuation and lengths stay.

* card numbers of 13 to 19 digits (bare or in groups of four) whose Luhn digit holds: the digits before it are permuted
  and it is set anew;
* telephone numbers of 8 to 15 digits: the last ten digits (all with fewer);
* US social security numbers with an area, group and serial that are issued: permuted among these;
* IPv4 addresses (octets to 255, no leading zeros): the 32 bits;
* real days of 1800 to 2199: the day's number within the 400 years. A slashed date is read month first and a dotted one
  day first; one that has a day above 12 in the month's place is read the other way round, and is permuted among the
  dates that have. So no two dates of a format meet, and a day has the same pseudonym in each format read its usual way;
* e-mail addresses: local part and domain become a keyed digest under ``invalid``, an address without a fixed format;
* secrets (long hexadecimal runs, access keys): a keyed digest of the same length, prefix and alphabet (hexadecimal runs
  with a capital get capitals).

Digests of different strings differ but for chance: 64 bits of a local part, 32 of a domain, all of a secret's length.

The pattern has no group that a text can make Java's matcher enter recursively without bound (the one repeated group is possessive, which
is a loop), and no place of a text is scanned more than a few times, so texts of any length are safe.

The key is hashed before it enters the plan; who can read plans can still make pseudonyms, so set
``spark.sql.redaction.string.regex`` where plans are logged. Null texts stay null, empty ones empty. Other columns are not read.
"""

from __future__ import annotations

import hashlib

from pyspark.sql import DataFrame
from pyspark.sql import functions as F

_EDGE, _END = r"(?<![0-9A-Za-z])", r"(?![0-9A-Za-z])"
_OCTET = "(?:25[0-5]|2[0-4][0-9]|1[0-9][0-9]|[1-9]?[0-9])"
FORMS = {
    "email": r"(?<![A-Za-z0-9._%+-])[A-Za-z0-9._%+-]++@[A-Za-z0-9-]++(?:\.[A-Za-z0-9-]++)++",
    "ip": rf"(?<![0-9A-Za-z.]){_OCTET}\.{_OCTET}\.{_OCTET}\.{_OCTET}(?![0-9A-Za-z]|\.[0-9])",
    "date": _EDGE + r"(?:(?:18|19|20|21)[0-9]{2}-(?:0[1-9]|1[0-2])-(?:0[1-9]|[12][0-9]|3[01])|(?:0[1-9]|[12][0-9]|3[01])([./])(?:0[1-9]|[12][0-9]|3[01])\1(?:18|19|20|21)[0-9]{2})" + _END,
    "ssn": _EDGE + r"(?!000|666|9)[0-9]{3}-(?!00)[0-9]{2}-(?!0000)[0-9]{4}(?![0-9A-Za-z-])",
    "card": _EDGE + r"(?:[0-9]{4}[ -][0-9]{4}[ -][0-9]{4}[ -][0-9]{4}|[0-9]{13,19}+)" + _END,
    "secret": _EDGE + r"(?:AKIA[0-9A-Z]{16}|gh[pousr]_[A-Za-z0-9]{36}|sk-[A-Za-z0-9]{20,}+|(?=[0-9]*+[a-fA-F])[0-9a-fA-F]{32,}+)" + _END,
    "phone": r"(?<![0-9A-Za-z+(])(?:\+[0-9]{1,3}[ .-]?(?:\([0-9]{1,4}\)[ .-]?)?[0-9]{2,4}(?:[ .-]?[0-9]{2,4}){1,3}|\([0-9]{3}\) ?[0-9]{3}[ .-][0-9]{4}|[0-9]{3}[.-][0-9]{3}[.-][0-9]{4})" + _END,
}
PATTERN = "|".join(FORMS.values())
ROUNDS = 8
#: 400 Gregorian years from 1800-01-01 on, as a product of two sizes; and the days in them after the 12th of a month.
DAYS = (189, 773)
LATE_DAYS = (9, 9833)
_FIRST = "date'1800-01-01'"
#: Issued areas (001 to 899 but 666), and groups (01 to 99) by serials (0001 to 9999).
SSNS = (898, 99 * 9999)


def _let(name: str, value: str, body: str) -> str:
    """SQL for ``body`` with ``name`` bound to ``value``, which is evaluated once."""
    return f"transform(array({value}), {name} -> {body})[0]"


def _feistel(key: str, tag: str, left: str, right: str, a: str | int, b: str | int, rounds: int = ROUNDS) -> str:
    """SQL for struct(l, r): both halves after the rounds; ``tag`` keeps formats apart."""
    other = "if(i % 2 = 0, s.r, s.l)"
    f = f"cast(conv(substr(sha2(concat('{key}|', {tag}, '|', i, '|', {other}), 256), 1, 15), 16, 10) as bigint)"
    return f"aggregate(sequence(0, {rounds - 1}), named_struct('l', cast({left} as bigint), 'r', cast({right} as bigint)), (s, i) -> if(i % 2 = 0, named_struct('l', (s.l + {f}) % {a}, 'r', s.r), named_struct('l', s.l, 'r', (s.r + {f}) % {b})))"


def _digits(key: str, tag: str, value: str) -> str:
    """SQL for a string of 2 to 30 digits permuted within its length."""
    half = "cast(length(d) / 2 as int)"
    ten = lambda n: f"cast(rpad('1', {n} + 1, '0') as bigint)"
    run = _feistel(key, f"concat({tag}, length(d))", f"left(d, {half})", f"right(d, length(d) - {half})", ten(half), ten(f"(length(d) - {half})"))
    return _let("d", value, _let("x", run, f"concat(lpad(cast(x.l as string), {half}, '0'), lpad(cast(x.r as string), length(d) - {half}, '0'))"))


def _put(m: str, digits: str) -> str:
    """SQL for a string with its digits replaced one by one."""
    return _let("n", digits, f"array_join(transform(sequence(1, length({m})), i -> if(substr({m}, i, 1) between '0' and '9', substr(n, length(regexp_replace(substr({m}, 1, i), '[^0-9]', '')), 1), substr({m}, i, 1))), '')")


def _card(m: str, key: str) -> str:
    moved = _digits(key, "'card'", "left(v, length(v) - 1)")
    whole = _let("q", moved, "concat(q, filter(transform(sequence(0, 9), c -> cast(c as string)), c -> luhn_check(concat(q, c)))[0])")
    return _let("v", f"regexp_replace({m}, '[^0-9]', '')", f"if(luhn_check(v), {_put(m, whole)}, null)")


def _phone(m: str, key: str) -> str:
    moved = f"concat(left(v, length(v) - least(10, length(v))), {_digits(key, repr('phone'), 'right(v, least(10, length(v)))')})"
    return _let("v", f"regexp_replace({m}, '[^0-9]', '')", f"if(length(v) between 8 and 15, {_put(m, moved)}, null)")


def _ssn(m: str, key: str) -> str:
    part = lambda at, n: f"cast(substr({m}, {at}, {n}) as bigint)"
    moved = _feistel(key, "'ssn'", f"{part(1, 3)} - if({part(1, 3)} > 666, 2, 1)", f"({part(5, 2)} - 1) * 9999 + {part(8, 4)} - 1", *SSNS)
    two = lambda n, width: f"lpad(cast({n} as string), {width}, '0')"
    return _let("x", moved, f"concat_ws('-', {two('x.l + if(x.l >= 665, 2, 1)', 3)}, {two('x.r div 9999 + 1', 2)}, {two('x.r % 9999 + 1', 4)})")


def _ip(m: str, key: str) -> str:
    octet = lambda i: f"cast(split({m}, '[.]')[{i}] as bigint)"
    return _let("x", _feistel(key, "'ip'", f"{octet(0)} * 256 + {octet(1)}", f"{octet(2)} * 256 + {octet(3)}", 65536, 65536), "concat_ws('.', x.l div 256, x.l % 256, x.r div 256, x.r % 256)")


def _any_day(m: str, form: str, key: str) -> str:
    moved = _feistel(key, "'date'", f"n div {DAYS[1]}", f"n % {DAYS[1]}", *DAYS)
    return _let("n", f"datediff(try_to_date({m}, '{form}'), {_FIRST})", _let("x", moved, f"date_format(date_add({_FIRST}, cast(x.l * {DAYS[1]} + x.r as int)), '{form}')"))


def _late_day(m: str, form: str, key: str) -> str:
    """Days after the 12th alone, numbered without the others: months before a month give its days less 12 each."""
    before = lambda month: f"(datediff(add_months({_FIRST}, {month}), {_FIRST}) - 12 * {month})"
    months = f"cast(months_between(trunc(t, 'MM'), {_FIRST}) as int)"
    moved = _feistel(key, "'late'", f"n div {LATE_DAYS[1]}", f"n % {LATE_DAYS[1]}", *LATE_DAYS, rounds=2 * ROUNDS)
    number, every = f"x.l * {LATE_DAYS[1]} + x.r", LATE_DAYS[0] * LATE_DAYS[1]
    near = "cast(y * 4800 div {every} as int)".format(every=every)
    month = f"filter(sequence(greatest({near} - 2, 0), least({near} + 2, 4799)), k -> {before('k')} <= y and y < {before('(k + 1)')})[0]"
    back = _let("y", f"cast({number} as int)", _let("k", month, f"date_format(date_add(add_months({_FIRST}, k), y - {before('k')} + 12), '{form}')"))
    return _let("t", f"try_to_date({m}, '{form}')", _let("n", f"{before(months)} + day(t) - 13", _let("x", moved, back)))


def _date(m: str, key: str) -> str:
    """Null for days that are none, as the 30th of February."""
    valid = lambda form: f"try_to_date({m}, '{form}') is not null"
    usual = {"-": "yyyy-MM-dd", "/": "MM/dd/yyyy", ".": "dd.MM.yyyy"}
    other = {"/": "dd/MM/yyyy", ".": "MM.dd.yyyy"}
    cases = [f"when instr({m}, '{c}') > 0 and {valid(form)} then {_any_day(m, form, key)}" for c, form in usual.items()]
    cases += [f"when instr({m}, '{c}') > 0 and {valid(form)} then {_late_day(m, form, key)}" for c, form in other.items()]
    return f"case {' '.join(cases)} end"


def _email(m: str, key: str) -> str:
    return f"concat('p', substr(sha2(concat('{key}|email|', lower({m})), 256), 1, 16), '@', substr(sha2(concat('{key}|domain|', lower(split({m}, '@')[1])), 256), 1, 8), '.invalid')"


def _secret(m: str, key: str) -> str:
    hexes = _let("h", f"rpad('', length({m}), sha2(concat('{key}|secret|', {m}), 512))", f"if({m} rlike '[A-F]', upper(h), h)")
    letters = f"translate(base64(unhex(sha2(concat('{key}|secret|', {m}), 512))), '+/=\\r\\n', 'q7')"
    start = f"regexp_extract({m}, '^(AKIA|gh[pousr]_|sk-)', 1)"
    keyed = _let("s", start, _let("h", f"rpad('', length({m}) - length(s), {letters})", "concat(s, if(s = 'AKIA', upper(h), h))"))
    return f"if({m} rlike '^(?:AKIA|gh[pousr]_|sk-)', {keyed}, {hexes})"


def pseudonym(m: str, key: str) -> str:
    """SQL for the pseudonym of one match, null for what is no valid value; ``key`` is a hexadecimal digest."""
    is_a = lambda form: f"{m} rlike '^(?:" + FORMS[form].replace("\\", "\\\\").replace("'", "\\'") + ")$'"
    return (
        f"case when instr({m}, '@') > 0 then {_email(m, key)} when length({m}) > 40 or {m} rlike '^[A-Za-z]' or ({m} rlike '^[0-9a-fA-F]{{32,}}$') then {_secret(m, key)} "
        f"when {is_a('ip')} then {_ip(m, key)} when {is_a('date')} then {_date(m, key)} when {is_a('ssn')} then {_ssn(m, key)} "
        f"when {is_a('card')} then {_card(m, key)} else {_phone(m, key)} end"
    )


def pseudonymise(docs: DataFrame, key: str, count: str | None = None) -> DataFrame:
    """``docs`` with pseudonyms in ``text``; ``count`` names a further column (replaced if there) for the number of strings replaced."""
    if not key:
        raise ValueError("pseudonyms need a key")
    secret = hashlib.sha256(key.encode()).hexdigest()
    t, work, new = F.col("text").cast("string"), "__pii_cut", "__pii_new"
    cut = F.struct(F.split(t, PATTERN, -1).alias("parts"), F.regexp_extract_all(t, F.lit(PATTERN), F.lit(0)).alias("found"))
    out = docs.withColumn(work, F.when(t.rlike(PATTERN), cut)).withColumn(new, F.expr(f"transform({work}.found, m -> {pseudonym('m', secret)})"))
    swapped = F.expr(f"zip_with({work}.found, {new}, (m, p) -> coalesce(p, m))")
    done = F.concat(F.array_join(F.zip_with(F.expr(f"slice({work}.parts, 1, size({work}.found))"), swapped, lambda p, s: F.concat(p, s)), ""), F.element_at(F.col(f"{work}.parts"), -1))
    columns = {"text": F.when(F.col(work).isNull(), t).otherwise(done)}
    if count:
        columns[count] = F.coalesce(F.size(F.filter(new, lambda p: p.isNotNull())), F.lit(0)).cast("long")
        out = out.drop(count)
    return out.withColumns(columns).drop(work, new)
