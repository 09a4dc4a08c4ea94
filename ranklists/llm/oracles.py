"""SQL twins (DuckDB) of the span operators, written from the contract's plain patterns."""
from __future__ import annotations

from ranklists.llm import pii, secrets

# The contract's patterns in their plain form, and those of the added kinds.
PII = {
    "email": r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:\.[A-Za-z0-9-]+)+", "ip": r"[0-9]+\.[0-9]+\.[0-9]+\.[0-9]+", "card": r"[0-9](?:[\x20-]?[0-9])+",
    "phone": r"\+[0-9][\x20().0-9-]+[0-9]", "iban": r"\b[A-Z]{2}[0-9]{2}(?:\x20?[A-Z0-9]){11,30}\b", "ssn": r"\b[0-9]{3}-[0-9]{2}-[0-9]{4}\b",
}
SECRETS = {
    "assign": r"(?i:password|passwd|secret|token|api_?key)[\"'']?\x20*[:=]\x20*[\"'']?[A-Za-z0-9+/_.=-]+", "access": r"AKIA[A-Z0-9]+", "hex": r"[0-9a-f]+",
    "pem": r"-----BEGIN [A-Z ]{0,40}PRIVATE KEY-----", "jwt": r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}",
}
_DIGITS = "regexp_replace(m, '[^0-9]', '', 'g')"
_LUHN = f"list_sum([CASE WHEN k % 2 = 1 THEN CASE WHEN CAST(reverse({_DIGITS})[k + 1] AS INTEGER) > 4 THEN CAST(reverse({_DIGITS})[k + 1] AS INTEGER) * 2 - 9 ELSE CAST(reverse({_DIGITS})[k + 1] AS INTEGER) * 2 END ELSE CAST(reverse({_DIGITS})[k + 1] AS INTEGER) END FOR k IN range(0, length({_DIGITS}))]) % 10 = 0"
_TURNED = "(replace(m, ' ', '')[5:] || replace(m, ' ', '')[1:4])"
#: Up to 68 digits in four parts of 17, each taken modulo 97 with what the part before left.
_NUMBER = f"lpad(list_aggregate([CASE WHEN c >= 'A' THEN CAST(ascii(c) - 55 AS VARCHAR) ELSE c END FOR c IN string_split({_TURNED}, '')], 'string_agg', ''), 68, '0')"


def _mod97() -> str:
    left = "0"
    for k in range(4):
        left = f"((CAST({left} AS HUGEINT) * 100000000000000000 + CAST({_NUMBER}[{17 * k + 1}:{17 * k + 17}] AS HUGEINT)) % 97)"
    return f"{left} = 1"


_PII_TESTS = {
    "ip": "list_bool_and([length(ltrim(x, '0')) <= 3 AND coalesce(TRY_CAST(ltrim(x, '0')[1:3] AS INTEGER), 0) <= 255 FOR x IN string_split(m, '.')])",
    "card": f"length({_DIGITS}) BETWEEN 16 AND 19 AND {_LUHN}", "phone": f"length({_DIGITS}) BETWEEN 8 AND 15", "iban": _mod97(),
}
_SECRET_TESTS = {
    "assign": r"length(regexp_replace(m, '^[A-Za-z_]+[\"'']?\x20*[:=]\x20*[\"'']?', '')) >= 6", "access": "length(m) >= 20", "hex": "length(m) >= 24",
}


def _spans(patterns: dict[str, str], tests: dict[str, str]) -> str:
    """CTEs d (doc_id, t) and s (doc_id, kind, o, s, e, m): spans that pass their kind's test."""
    parts = []
    for o, (kind, pattern) in enumerate(patterns.items()):
        parts.append(
            f"SELECT doc_id, t, '{kind}' AS kind, {o} AS o, s, s + length(m) AS e, m FROM (SELECT doc_id, t, ms[i] AS m, "
            "CAST(list_sum([length(x) FOR x IN gs[1:i]]) + coalesce(list_sum([length(x) FOR x IN ms[1:i - 1]]), 0) AS BIGINT) AS s FROM "
            "(SELECT doc_id, t, ms, gs, unnest(range(1, len(ms) + 1)) AS i FROM "
            f"(SELECT doc_id, t, regexp_extract_all(t, '{pattern}', 0) AS ms, string_split_regex(t, '{pattern}') AS gs FROM d) a) b) c WHERE {tests.get(kind, 'true')}")
    return "WITH d AS (SELECT doc_id, coalesce(text, '') AS t FROM documents), s AS (" + " UNION ALL ".join(parts) + ")"


def _counts(kinds: list[str]) -> str:
    return ", ".join(f"CAST(count(*) FILTER (WHERE kind = '{k}') AS BIGINT) AS n_{k}" for k in kinds)


def _joined(order: str, where: str = "true") -> str:
    return f"coalesce(string_agg(kind || ':' || s || ':' || e, ',' ORDER BY {order}) FILTER ({where}), '')"


def secrets_sql() -> str:
    kinds = secrets.BASE
    base = "kind IN (" + ", ".join(f"'{k}'" for k in kinds) + ")"
    return (
        f"{_spans(SECRETS, _SECRET_TESTS)} SELECT d.doc_id, {_counts(kinds)}, sha256({_joined('s, o', f'WHERE {base}')}) AS base_sha256, {_joined('s, o', 'WHERE kind IS NOT NULL')} AS spans, "
        f"sha256(any_value(d.t)) AS blob, CAST({secrets.RULE_VERSION} AS INTEGER) AS rule_version FROM d LEFT JOIN s ON d.doc_id = s.doc_id GROUP BY d.doc_id")


def pii_sql() -> str:
    kinds, added = pii.BASE, pii.ADDED
    base = "kind IN (" + ", ".join(f"'{k}'" for k in kinds) + ")"
    start = " ".join(f"WHEN '{k}' THEN {pii.START[k] + pii.CONFIRMED.get(k, 0.0)}" for k in PII)
    near = " ".join(f"WHEN '{k}' THEN regexp_matches(before, '{pii.CONTEXT[k]}')" for k in PII)
    added_in = "kind IN (" + ", ".join(f"'{k}'" for k in added) + ")"
    return (
        f"{_spans(PII, _PII_TESTS)}, b AS (SELECT *, lower(substring(t, CAST(greatest(s - {pii.WINDOW}, 0) + 1 AS BIGINT), CAST(s - greatest(s - {pii.WINDOW}, 0) AS BIGINT))) AS before FROM s), "
        f"c AS (SELECT *, least(CAST(CASE kind {start} END AS DOUBLE) + CASE WHEN CASE kind {near} END THEN {pii.NEAR} ELSE 0 END, 1.0) AS score FROM b), "
        f"f AS (SELECT * FROM c WHERE NOT ({added_in}) OR score >= {pii.THRESHOLD} - 1e-9) "
        f"SELECT d.doc_id, {_counts(kinds)}, sha256({_joined('o, s', f'WHERE {base}')}) AS base_sha256, {_joined('o, s', 'WHERE kind IS NOT NULL')} AS spans, {_counts(added)}, "
        "coalesce(string_agg(printf('%.1f', score), ',' ORDER BY o, s) FILTER (WHERE kind IS NOT NULL), '') AS scores FROM d LEFT JOIN f ON d.doc_id = f.doc_id GROUP BY d.doc_id")
