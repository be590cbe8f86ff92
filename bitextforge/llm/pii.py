"""Format-preserving pseudonyms of personal data, by keyed Feistel permutations in plain SQL.

Values that validate (Luhn, modulus 97, calendar dates, address octets, number formats)
are permuted within their own format under a secret key; equal values get equal
pseudonyms in all documents, also when written with other separators or, for e-mail, in
another case. Every step is a permutation, so different values stay different:

* strings: a Feistel network whose round shifts every digit, capital and small letter of
  one half within its kind by a keyed hash of the other half; other signs stay;
* cards and IBANs: the payload is permuted and the check digits are made anew;
* dates: the day's place in a 400-year cycle (146,097 days = 189 * 773) by a Feistel
  network over two mixed radices;
* addresses: both 16-bit halves.

All of it is DataFrame expressions: a text is split at its candidates, each candidate is
classified, validated and permuted, and the parts are joined again. Texts without any
digit, at-sign, colon or equals sign are passed on after one scan.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

#: The setting that holds the secret key.
KEY_SETTING = "spark.bitextforge.pii.key"
#: A public key for tests and the registered queries, whose tables are invented; it protects nobody.
PUBLIC_KEY = "public key of the test tables"
ROUNDS = 8
CHUNK = 64

OCTET = "(?:25[0-5]|2[0-4][0-9]|1?[0-9]?[0-9])"
#: Formats of the candidates, in order of precedence.
PATTERNS = {
    "email": r"(?<![A-Za-z0-9._%+\-])[A-Za-z0-9._%+\-]{1,64}+@(?:[A-Za-z0-9\-]{1,63}+\.){1,126}[A-Za-z]{2,63}",
    "secret": r"\bAKIA[0-9A-Z]{16}\b|\bgh[pousr]_[A-Za-z0-9]{36}\b|\bsk-[A-Za-z0-9]{20,}\b|(?i:\b(?:password|passwd|pwd|secret|token|api[_\-]?key)[\"']?\s{0,3}[:=]\s{0,3}[\"']?)[^\s\"',;]{6,}|\b(?=[a-f]*[0-9])(?=[0-9]*[a-f])[0-9a-f]{32,64}\b",
    "iban": r"\b[A-Z]{2}[0-9]{2}(?: ?[A-Z0-9]{4}){2,7}(?: ?[A-Z0-9]{1,3})?\b",
    "ip": rf"(?<![0-9.]){OCTET}(?:\.{OCTET}){{3}}(?!\.?[0-9])",
    "date": r"(?<![0-9./\-])(?:[0-9]{4}-[0-9]{2}-[0-9]{2}|[0-9]{1,2}/[0-9]{1,2}/[0-9]{4}|[0-9]{1,2}\.[0-9]{1,2}\.[0-9]{4})(?![0-9/\-])",
    "ssn": r"(?<![0-9\-])[0-9]{3}-[0-9]{2}-[0-9]{4}(?![0-9\-])",
    "phone": r"(?<![0-9A-Za-z])\+[0-9]{1,3}[ .\-]?(?:\([0-9]{1,4}\)[ .\-]?)?[0-9]{2,4}(?:[ .\-]?[0-9]{2,4}){1,4}(?![0-9])|(?<![0-9(])\([0-9]{3}\) ?[0-9]{3}[ .\-][0-9]{4}(?![0-9])|(?<![0-9.\-])[0-9]{3}[.\-][0-9]{3}[.\-][0-9]{4}(?![0-9])",
    "card": r"(?<![0-9.\-])[0-9](?:[ \-]?[0-9]){12,18}(?![0-9])",
}
ANY = "|".join(f"(?:{p})" for p in PATTERNS.values())


def _text(value: str) -> str:
    return "'" + value.replace("\\", "\\\\").replace("'", "\\'") + "'"


def _hash(key: str, *parts: str) -> str:
    return f"sha2(concat_ws(':', {_text(key)}, {', '.join(parts)}), 512)"


def _shifted(s: str, h: str) -> str:
    """Every letter and digit of s moved within its kind by four hex digits of h."""
    return f"""array_join(transform(sequence(1, length({s})), i -> aggregate(array(named_struct('c', ascii(substr({s}, i, 1)), 'k', cast(conv(substr({h}, 1 + pmod((i - 1) * 4, 128), 4), 16, 10) as int))), '',
        (acc, x) -> CASE WHEN x.c BETWEEN 48 AND 57 THEN chr(48 + pmod(x.c - 48 + x.k, 10)) WHEN x.c BETWEEN 65 AND 90 THEN chr(65 + pmod(x.c - 65 + x.k, 26))
        WHEN x.c BETWEEN 97 AND 122 THEN chr(97 + pmod(x.c - 97 + x.k, 26)) ELSE substr({s}, i, 1) END)), '')"""


def permuted(s: str, key: str, domain: str) -> str:
    """SQL of the Feistel permutation of a string expression; one character is shifted by the key alone."""
    start = f"named_struct('l', substr(v, 1, cast(length(v) / 2 as int)), 'r', substr(v, cast(length(v) / 2 as int) + 1))"
    step = f"(acc, j) -> aggregate(array({_hash(key, _text(domain), 'j', 'length(acc.l)', 'acc.r')}), acc, (a, h) -> named_struct('l', a.r, 'r', CASE WHEN length(a.l) = 0 THEN '' ELSE {_shifted('a.l', 'h')} END))"
    whole = f"aggregate(sequence(1, {ROUNDS}), {start}, {step}, acc -> concat(acc.l, acc.r))"
    single = f"aggregate(array({_hash(key, _text(domain))}), v, (a, h) -> {_shifted('a', 'h')})"
    return f"element_at(transform(array({s}), v -> CASE WHEN length(v) = 0 THEN v WHEN length(v) = 1 THEN {single} ELSE {whole} END), 1)"


def _digits(s: str) -> str:
    return f"regexp_replace({s}, '[^0-9]', '')"


def _refilled(form: str, new: str, kind: str = "[^0-9]") -> str:
    """The signs of `form` in place, with its other characters replaced in order by those of `new`."""
    sign = f"substr({form}, i, 1)"
    return f"array_join(transform(sequence(1, length({form})), i -> CASE WHEN {sign} RLIKE '{kind}' THEN {sign} ELSE substr({new}, length(regexp_replace(substr({form}, 1, i), '{kind}', '')), 1) END), '')"


def luhn_sum(d: str) -> str:
    """The Luhn sum of a digit string whose last digit is the check digit."""
    return f"""aggregate(sequence(1, length({d})), 0, (acc, i) -> acc + CASE WHEN pmod(length({d}) - i, 2) = 0 THEN cast(substr({d}, i, 1) as int)
        ELSE pmod(cast(substr({d}, i, 1) as int) * 2, 10) + cast(cast(substr({d}, i, 1) as int) * 2 / 10 as int) END)"""


def mod_97(s: str) -> str:
    """The remainder by 97 of an IBAN moved round and written in digits (A is 10)."""
    c = f"ascii(substr({s}, i, 1))"
    return f"aggregate(sequence(1, length({s})), 0, (acc, i) -> CASE WHEN {c} >= 65 THEN pmod(acc * 100 + {c} - 55, 97) ELSE pmod(acc * 10 + {c} - 48, 97) END)"


def _bound(value: str, name: str, body: str) -> str:
    """body with name bound to value, so that value is computed once."""
    return f"element_at(transform(array({value}), {name} -> {body}), 1)"


def _card(m: str, key: str) -> str:
    fresh = permuted("substr(d, 1, length(d) - 1)", key, "card")
    checked = _bound(fresh, "p", _bound(f"pmod(10 - pmod({luhn_sum('concat(p, ' + _text('0') + ')')}, 10), 10)", "x", "concat(p, cast(x as string))"))
    return _bound(_digits(m), "d", f"CASE WHEN length(d) BETWEEN 13 AND 19 AND d RLIKE '[1-9]' AND pmod({luhn_sum('d')}, 10) = 0 THEN {_bound(checked, 'n', _refilled(m, 'n'))} END")


def _iban(m: str, key: str) -> str:
    moved = "concat(substr(b, 5), substr(b, 1, 4))"
    fresh = permuted("substr(b, 5)", key, "iban")
    check = f"lpad(cast(98 - {mod_97('concat(p, substr(b, 1, 2), ' + _text('00') + ')')} as string), 2, '0')"
    made = _bound(fresh, "p", f"concat(substr(b, 1, 2), {check}, p)")
    return _bound(f"replace({m}, ' ', '')", "b", f"CASE WHEN length(b) BETWEEN 15 AND 34 AND {_bound(moved, 'q', mod_97('q'))} = 1 THEN {_bound(made, 'n', _refilled(m, 'n', ' '))} END")


def _number(key: str, *parts: str) -> str:
    return f"cast(conv(substr({_hash(key, *parts)}, 1, 15), 16, 10) as bigint)"


def _two_radices(x: str, y: str, a: int, b: int, key: str, domain: str) -> str:
    """A Feistel permutation of (x, y) with x below a and y below b, as a struct."""
    step = f"""(acc, j) -> CASE WHEN pmod(j, 2) = 0 THEN named_struct('x', pmod(acc.x + {_number(key, _text(domain), 'j', 'acc.y')}, {a}L), 'y', acc.y)
        ELSE named_struct('x', acc.x, 'y', pmod(acc.y + {_number(key, _text(domain), 'j', 'acc.x')}, {b}L)) END"""
    return f"aggregate(sequence(1, {ROUNDS}), named_struct('x', cast({x} as bigint), 'y', cast({y} as bigint)), {step})"


def _date(m: str, key: str) -> str:
    two = lambda f: f"CASE WHEN m RLIKE '^[0-9]{{2}}.[0-9]{{2}}.' THEN '{f}' ELSE '{f.replace('dd', 'd').replace('MM', 'M')}' END"
    form = f"""CASE WHEN m LIKE '____-%' THEN 'yyyy-MM-dd' WHEN m LIKE '%.%' THEN {two('dd.MM.yyyy')}
        WHEN cast(split(m, '/')[0] as int) > 12 THEN {two('dd/MM/yyyy')} ELSE {two('MM/dd/yyyy')} END"""
    shown = {"yyyy-MM-dd": "yyyy-MM-dd", "dd.MM.yyyy": "dd.MM.yyyy", "dd/MM/yyyy": "dd/MM/yyyy", "MM/dd/yyyy": "MM/dd/yyyy", "d.M.yyyy": "d.M.yyyy", "d/M/yyyy": "d/M/yyyy", "M/d/yyyy": "M/d/yyyy"}
    parse = "CASE f " + " ".join(f"WHEN '{k}' THEN to_date(try_to_timestamp(m, '{v}'))" for k, v in shown.items()) + " END"
    show = "CASE f " + " ".join(f"WHEN '{k}' THEN date_format(e, '{v}')" for k, v in shown.items()) + " END"
    day = "datediff(t, date'1800-01-01')"
    new = f"date_add(date'1800-01-01', cast(floor({day} / 146097D) * 146097 + z.x * 773 + z.y as int))"
    net = _two_radices(f"floor(pmod({day}, 146097) / 773D)", f"pmod(pmod({day}, 146097), 773)", 189, 773, key, "date")
    # another order of day and month than the first one tried stays linked by its own reading
    return _bound(m, "m", _bound(form, "f", _bound(parse, "t", f"CASE WHEN t IS NOT NULL THEN {_bound(net, 'z', _bound(new, 'e', show))} END")))


def _ip(m: str, key: str) -> str:
    part = lambda i: f"cast(split({m}, '[.]')[{i}] as bigint)"
    net = _two_radices(f"{part(0)} * 256 + {part(1)}", f"{part(2)} * 256 + {part(3)}", 65536, 65536, key, "ip")
    return _bound(net, "z", "concat_ws('.', cast(z.x div 256 as string), cast(pmod(z.x, 256) as string), cast(z.y div 256 as string), cast(pmod(z.y, 256) as string))")


def _phone(m: str, key: str) -> str:
    cut = "greatest(length(d) - 10, 0)"
    return _bound(_digits(m), "d", _bound(f"concat(substr(d, 1, {cut}), {permuted(f'substr(d, {cut} + 1)', key, 'phone')})", "n", _refilled(m, "n")))


def _email(m: str, key: str) -> str:
    low = f"lower({m})"
    local, domain = f"substring_index({low}, '@', 1)", f"substring_index({low}, '@', -1)"
    return f"concat({permuted(local, key, 'email')}, '@', {domain})"


def _secret(m: str, key: str) -> str:
    prefix = f"regexp_extract({m}, '^(AKIA|gh._|sk-|(?i:(?:password|passwd|pwd|secret|token|api[_\\\\-]?key)[\"\\']?\\\\s*[:=]\\\\s*[\"\\']?))', 1)"
    # a long secret is permuted piece by piece, so that its cost stays in proportion to its length
    piece = permuted("x", key, "secret")
    pieces = f"array_join(transform(regexp_extract_all(substr({m}, length(q) + 1), '(?s).{{1,{CHUNK}}}', 0), x -> {piece}), '')"
    return _bound(prefix, "q", f"concat(q, {pieces})")


MAKERS = {"email": _email, "secret": _secret, "iban": _iban, "ip": _ip, "date": _date, "ssn": lambda m, key: _bound(permuted(_digits(m), key, "ssn"), "n", _refilled(m, "n")), "phone": _phone, "card": _card}


def pseudonym(m: str, key: str) -> str:
    """SQL of a struct (kind, value) for a candidate; kind is null where the candidate does not validate."""
    kind = "CASE " + " ".join(f"WHEN {m} RLIKE {_text('^(?:' + p + ')$')} THEN '{k}'" for k, p in PATTERNS.items()) + " END"
    value = "CASE k " + " ".join(f"WHEN '{k}' THEN {MAKERS[k](m, key)}" for k in PATTERNS) + " END"
    return _bound(kind, "k", _bound(value, "w", f"named_struct('kind', CASE WHEN w IS NULL THEN NULL ELSE k END, 'value', coalesce(w, {m}))"))


def query_key(spark: SparkSession) -> str:
    """The session's key, or the public one where none is set: for queries over invented tables only."""
    return spark.conf.get(KEY_SETTING, PUBLIC_KEY)


def pseudonymise(docs: DataFrame, key: str | None = None, column: str = "text") -> DataFrame:
    """docs with the personal data of one column replaced, and `pii` added: a map from kinds to counts.

    The key is secret; without one given it is read from the session's KEY_SETTING, and
    without that there is no pseudonym to make: this raises. Every pattern takes time in
    proportion to the text, and no pattern nests repetitions deeper than a domain's labels.

    Null texts stay null and empty ones empty, with an empty map; all other columns and
    rows are passed on as they are, except that a column named `pii` is replaced.
    """
    key = key or docs.sparkSession.conf.get(KEY_SETTING, None)
    if not key:
        raise ValueError(f"pseudonyms need a secret key: give one, or set {KEY_SETTING}")
    text = f"`{column}`"
    found = f"regexp_extract_all({text}, {_text(ANY)}, 0)"
    held = "_made"
    while held in {c.lower() for c in docs.columns}:
        held = f"_{held}"
    made = f"CASE WHEN {text} RLIKE '[0-9@:=]' THEN transform({found}, m -> {pseudonym('m', key)}) ELSE cast(array() as array<struct<kind:string,value:string>>) END"
    joined = f"CASE WHEN size({held}) > 0 THEN array_join(zip_with(split({text}, {_text(ANY)}, -1), {held}, (a, b) -> concat(a, coalesce(b.value, ''))), '') ELSE {text} END"
    kinds = ", ".join(f"'{k}', size(filter({held}, x -> x.kind = '{k}'))" for k in PATTERNS)
    others = [F.col(f"`{c}`") for c in docs.columns if c not in (column, "pii")]
    out = docs.select(*others, F.col(text), F.expr(made).alias(held))
    counts: Column = F.expr(f"map_filter(map({kinds}), (k, n) -> n > 0)")
    order = [c for c in docs.columns if c != "pii"]
    return out.select(*others, F.expr(joined).alias(column), counts.alias("pii")).select(*(f"`{c}`" for c in order), "pii")
