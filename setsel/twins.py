"""DuckDB twins: the building blocks of the oracle SQL, as common table expressions over the given tables."""

from __future__ import annotations

from setsel.functions.fixed import tau_units
from setsel.functions.hashing import DOMAIN, cutoff, salted

#: (sid, token, tf) of the collections that the oracles use.
TOKENS = {
    "order_part_names": "select l_orderkey sid, p_name token, count(*)::int tf from lineitem join part on p_partkey = l_partkey group by 1, 2",
    "order_brands": "select l_orderkey sid, p_brand token, count(*)::int tf from lineitem join part on p_partkey = l_partkey group by 1, 2",
    "order_parts": "select l_orderkey sid, l_partkey::varchar token, count(*)::int tf from lineitem group by 1, 2",
    "user_events": "select user_id sid, concat_ws(':', event_type, json_extract_string(props, '$.k')) token, count(*)::int tf from events group by 1, 2",
    "part_grams": "select p_partkey sid, substr(p_name, i::int, 3) token, count(*)::int tf from part, unnest(range(1, greatest(length(p_name) - 2, 1) + 1)) t(i) group by 1, 2",
    "customer_grams": "select c_custkey sid, substr(c_name, i::int, 3) token, count(*)::int tf from customer, unnest(range(1, greatest(length(c_name) - 2, 1) + 1)) t(i) group by 1, 2",
    "page_url_grams": "select page_id sid, substr(url, i::int, 3) token, count(*)::int tf from pages, unnest(range(1, greatest(length(url) - 2, 1) + 1)) t(i) group by 1, 2",
    "sentence_grams": r"""select sid, substr(piece, i::int, 3) token, count(*)::int tf from (
      select doc_id * 100000 + i sid, pieces[i] piece from (select doc_id, regexp_split_to_array(text, '[.\n]+') pieces from documents), unnest(range(1, len(pieces) + 1)) t(i)
    ), unnest(range(1, greatest(length(piece) - 2, 1) + 1)) g(i) where length(trim(piece, ' ')) >= 3 group by 1, 2""",
    "document_words": r"""select sid, token, count(*)::int tf from (
      select doc_id sid, unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) token from documents) where token <> '' group by 1, 2""",
    "turn_grams": "select sid, substr(piece, i::int, 3) token, count(*)::int tf from (select conv_id * 1000 + turn sid, text piece from conversations where text <> ''), unnest(range(1, greatest(length(piece) - 2, 1) + 1)) t(i) group by 1, 2",
    "turn_words": r"""select sid, token, count(*)::int tf from (
      select conv_id * 1000 + turn sid, unnest(regexp_split_to_array(lower(text), '[^\p{L}\p{N}]+')) token from conversations) where token <> '' group by 1, 2""",
    "sentence_words": r"""select sid, token, count(*)::int tf from (
      select sid, unnest(regexp_split_to_array(lower(piece), '[^\p{L}\p{N}]+')) token from (
        select doc_id * 100000 + i sid, pieces[i] piece from (select doc_id, regexp_split_to_array(text, '[.\n]+') pieces from documents), unnest(range(1, len(pieces) + 1)) t(i)
      ) where length(trim(piece, ' ')) >= 3) where token <> '' group by 1, 2""",
}


def h60(key: str, salt: int | str = 0) -> str:
    return f"('0x' || substr(sha1('{salted(salt)}' || {key}::varchar), 1, 15))::bigint"


def kept(rate: float, h: str = "h") -> str:
    return f"{h} <= {cutoff(rate)}"


def index(collection: str, salt: int | str = 0) -> str:
    """tokens, dict, lens, postings."""
    return f"""tokens as materialized ({TOKENS[collection]}),
    nn as (select count(distinct sid) n from tokens),
    dict as materialized (select token, count(*) df, floor(log2(1 + any_value(n) / count(*)) * 1000000000 + 0.5)::bigint idf9, max(tf) max_tf, any_value(n) n from tokens, nn group by token),
    weighed as (select sid, token, tf, idf9, tf * idf9 / 1e9 x from tokens join dict using (token)),
    lens as materialized (select sid, sqrt(sum(floor(x * x * 1e6 + 0.5)::bigint)::bigint / 1e6) len, sum(tf)::bigint size, max(tf) set_max_tf, {h60('sid', salt)} h from weighed group by sid),
    postings as materialized (select token, sid, tf, floor(tf * idf9 / len + 0.5)::bigint w9, len, size, set_max_tf, h from weighed join lens using (sid)),
    stats as (select token, count(*) list_size, max(w9) top_w9 from postings group by token)"""


def queries(m: int, seed: str = "q") -> str:
    """asked, q: the query tokens of the first m sets."""
    return f"""asked as materialized (select sid from lens order by sha1('{seed}' || sid::varchar), sid limit {m}),
    q as materialized (select sid qid, token, tf qtf, idf9, w9 qw9, len qlen, row_number() over (partition by sid order by idf9 desc, token)::int rk from postings join dict using (token) where sid in (select sid from asked)),
    ids as (select distinct qid from q)"""


def matches(name: str = "m", source: str = "postings", q: str = "q", where: str = "true") -> str:
    return f"""{name} as materialized (select qid, sid, sum(qw9 * w9)::bigint score18, min(rk) best_rk, max(tf) top_tf, any_value(len) len, any_value(h) h, list_sort(list(rk)) ranks
      from {q} join {source} using (token) where {where} group by qid, sid)"""


def reaches(tau: float) -> str:
    return f"score18 >= {tau_units(tau)}"


def per_query(name: str, source: str, tau: float, gate: str = "true", by: str = "qid") -> str:
    return f"{name} as (select {by}, count(*) filter (where {reaches(tau)} and {gate}) a, count(*) r, max(h) h_max from {source} group by {by})"


def d_hat(rate: float, scale: str = "observed_max") -> str:
    if scale == "observed_max":
        return f"case when r <= 1 or h_max = 0 then r / {rate!r}::double else (r - 1) * {float(DOMAIN)!r}::double / h_max end"
    if scale == "cutoff":
        return f"case when r <= 1 then r / {rate!r}::double else (r - 1) * {float(DOMAIN)!r}::double / {float(cutoff(rate))!r}::double end"
    if scale == "ratio":
        return f"r / {rate!r}::double"
    return "d::double"


def scaled(rate: float, scale: str = "observed_max") -> str:
    return f"coalesce(case when r = 0 then 0 else a * ({d_hat(rate, scale)}) / r end, 0)"
