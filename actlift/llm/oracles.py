"""DuckDB twins of the corpus queries that SQL can express in reasonable time, in forms of their own."""

from __future__ import annotations


def _either_case(word: str) -> str:
    return "".join(f"[{c.upper()}{c}]" if c.isalpha() else c for c in word)


_KEYS = "|".join(map(_either_case, ("password", "passwd", "secret", "token"))) + "|" + _either_case("api") + "_?" + _either_case("key")
#: The kinds in listed order, their expressions and the group that holds the value.
_SECRETS = {
    "assign": (f"""({_KEYS})["'']?\\x20*[:=]\\x20*["'']?([A-Za-z0-9+/_.=-]+)""", 2, "length(value) >= 6"),
    "access": ("AKIA[A-Z0-9]+", 0, "length(value) >= 20"),
    "hex": ("[0-9a-f]+", 0, "length(value) >= 24"),
    "jwt": (r"eyJ[A-Za-z0-9_-]{8,}\.eyJ[A-Za-z0-9_-]{8,}\.[A-Za-z0-9_-]{8,}", 0, "true"),
    "keyblock": ("-----BEGIN [A-Z ]{0,20}PRIVATE KEY-----", 0, "true"),
    "forge": ("gh[pousr]_[A-Za-z0-9]{36,}", 0, "true"),
}


def _found(rank: int, kind: str) -> str:
    pattern, group, ok = _SECRETS[kind]
    lengths = "coalesce(list_sum(list_transform({0}[1:{1}], lambda x: length(x))), 0)"
    return f"""SELECT rid, {rank} AS rank, '{kind}' AS kind, value, CAST(s AS BIGINT) AS s, CAST(s + length(whole) AS BIGINT) AS e FROM (
        SELECT rid, m[i] AS whole, v[i] AS value, {lengths.format('g', 'i')} + {lengths.format('m', 'i - 1')} AS s FROM (
            SELECT *, unnest(range(1, len(m) + 1)) AS i FROM (
                SELECT rid, regexp_extract_all(text, '{pattern}') AS m, regexp_extract_all(text, '{pattern}', {group}) AS v, string_split_regex(text, '{pattern}') AS g
                FROM docs WHERE regexp_matches(text, '{pattern}')))) WHERE {ok}"""


SECRETS = f"""
    WITH docs AS (SELECT row_number() OVER () AS rid, doc_id, coalesce(source, '') AS owner, coalesce(text, '') AS text FROM documents),
    c AS ({" UNION ALL ".join(_found(rank, kind) for rank, kind in enumerate(_SECRETS))}),
    o AS (SELECT kind, value, count(DISTINCT owner) AS owners, count(DISTINCT (owner, doc_id)) AS repos FROM c JOIN docs USING (rid) GROUP BY kind, value),
    j AS (SELECT c.*, owners, repos, owners < 3 AND NOT regexp_matches(lower(value), 'example|changeme|dummy|placeholder|your[_-]|xxxx') AND replace(value, left(value, 1), '') <> '' AS live
          FROM c JOIN o USING (kind, value)),
    r AS (SELECT rid, count(*) FILTER (WHERE kind = 'assign') AS n_assign, count(*) FILTER (WHERE kind = 'access') AS n_access, count(*) FILTER (WHERE kind = 'hex') AS n_hex,
            string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank) FILTER (WHERE rank < 3) AS base, string_agg(kind || ':' || s || ':' || e, ',' ORDER BY s, rank) AS spans,
            count(*) FILTER (WHERE live) AS n_live, count(*) FILTER (WHERE NOT live) AS n_example, max(owners) AS max_owners, max(repos) AS max_repos FROM j GROUP BY rid)
    SELECT doc_id, CAST(coalesce(n_assign, 0) AS BIGINT) AS n_assign, CAST(coalesce(n_access, 0) AS BIGINT) AS n_access, CAST(coalesce(n_hex, 0) AS BIGINT) AS n_hex, sha256(coalesce(base, '')) AS base_sha256,
        coalesce(spans, '') AS spans, CAST(coalesce(n_live, 0) AS BIGINT) AS n_live, CAST(coalesce(n_example, 0) AS BIGINT) AS n_example, CAST(coalesce(max_owners, 0) AS BIGINT) AS max_owners,
        CAST(coalesce(max_repos, 0) AS BIGINT) AS max_repos
    FROM docs LEFT JOIN r USING (rid)
"""

#: The digest in base 32: five hexadecimal digits give four letters.
WARC = """
    WITH p AS (SELECT page_id, encode(coalesce(html, '')) AS payload, max(page_id) OVER (PARTITION BY coalesce(html, '')) AS keeper FROM pages),
    h AS (SELECT *, sha1(payload) AS hex FROM p)
    SELECT page_id, CAST(octet_length(payload) AS BIGINT) AS payload_bytes,
        array_to_string(list_transform(range(32), lambda i: substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', CAST(1 + ((CAST('0x' || substr(hex, CAST(5 * (i // 4) + 1 AS BIGINT), 5) AS BIGINT) >> CAST(15 - 5 * (i % 4) AS BIGINT)) & 31) AS BIGINT), 1)), '') AS payload_digest,
        CASE WHEN page_id IS NULL OR page_id = keeper THEN 'response' ELSE 'revisit' END AS record_type, CASE WHEN page_id < keeper THEN keeper END AS refers_to
    FROM h
"""
