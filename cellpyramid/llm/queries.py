"""Queries of the training-data operators, as ``__spark_entry__.queries()`` registers them."""

from __future__ import annotations

from . import chat, decontaminate, html_text, langid, licenses, pieces, pii, quality, simhash, token_shards

QUERIES = {
    "op1_decontamination": decontaminate.query,
    "op2_licenses": licenses.query,
    "op3_sentencepiece": pieces.query,
    "op4_simhash": simhash.query,
    "op5_html_text": html_text.query,
    "op6_chat": chat.query,
    "op7_pii": pii.query,
    "op8_token_shards": token_shards.query,
    "op9_quality": quality.query,
    "op10_langid": langid.query,
}

_WORDS = r"regexp_extract_all(translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"


def _words_of(name: str, source: str, key: str) -> str:
    """Words of every row of a table that has any."""
    return f"{name}_words AS (SELECT * FROM (SELECT row_number() OVER () AS r, cast({key} as bigint) AS {key}, {_WORDS} AS w FROM {source} WHERE text IS NOT NULL) WHERE len(w) > 0)"


def _runs(name: str, key: str, width: str) -> str:
    """Distinct runs of ``width`` words of each row."""
    return f"SELECT DISTINCT r, {key}, {width} AS k, unnest(list_transform(range(1, len(w) - {width} + 2), lambda i: array_to_string(w[i:i + {width} - 1], ' '))) AS s FROM {name}"


_DECONTAMINATION = (
    f"WITH {_words_of('d', 'documents', 'doc_id')}, {_words_of('i', '(SELECT * FROM benchmark WHERE item_id IS NOT NULL)', 'item_id')}, "
    f"i AS ({_runs('i_words', 'item_id', 'least(5, len(w))')}), widths AS (SELECT DISTINCT k AS width FROM i), "
    f"d AS ({_runs('d_words JOIN widths ON len(w) >= width', 'doc_id', 'width')}), "
    "sizes AS (SELECT r, count(*) AS n FROM i GROUP BY r) "
    "SELECT d.doc_id, i.item_id, count(*) AS shared, any_value(n) AS item_shingles, count(*) / any_value(n) AS containment "
    "FROM d JOIN i USING (k, s) JOIN sizes ON sizes.r = i.r GROUP BY d.r, i.r, d.doc_id, i.item_id HAVING count(*) >= 0.8::DOUBLE * any_value(n)"
)

# Lengths: an opening tag has 6 characters, a closing tag and its newline 8; a backslash and < are two characters each.
_TURN_ORDER = "ORDER BY turn NULLS FIRST, role, text"
_CHAT = (
    "WITH t AS (SELECT cast(conv_id as bigint) AS conv_id, turn, coalesce(role, '') AS role, coalesce(text, '') AS text FROM conversations "
    r"UNION ALL SELECT -7, k, CASE k WHEN 0 THEN 'user' ELSE 'assistant' END, '\### Assistant: </turn> ok' FROM range(2) AS g(k)) "
    f"SELECT conv_id, count(*) AS n_turns, sha256(string_agg(role || chr(10) || text || chr(10), '' {_TURN_ORDER})) AS turns_sha256, "
    "cast(coalesce(sum(length(text)) FILTER (WHERE role = 'assistant'), 0) as bigint) AS loss_chars, "
    f"sha256(coalesce(string_agg(text, '' {_TURN_ORDER}) FILTER (WHERE role = 'assistant'), '')) AS loss_sha256, "
    r"cast(sum(15 + length(role) + length(regexp_replace(role, '[^\\<\n]+', '', 'g')) + length(text) + length(regexp_replace(text, '[^\\<]+', '', 'g'))) as bigint) AS formatted_chars "
    "FROM t GROUP BY conv_id"
)

#: DuckDB SQL for the queries that SQL can express whole; the rest are tested against brute force in tests/llm.
ORACLE_SQL: dict[str, str] = {"op1_decontamination": _DECONTAMINATION, "op6_chat": _CHAT}
