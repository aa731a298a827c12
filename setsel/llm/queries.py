"""The registered queries of this subpackage, and their SQL where SQL can express them."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import ann, fingerprints, licenses, mixing, packing, quality, sharding, simhash, suffixes, urls
from .common import table

SHARD_LIMIT = 1 << 20


def op1_mix_sources(spark: SparkSession, sf_dir: str) -> DataFrame:
    return mixing.Mix(table(spark, sf_dir, "documents")).taken()


def op2_quality_grades(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    graded = quality.classify(docs, quality.learn(docs, quality.graded(table(spark, sf_dir, "labels"))))
    return graded.select("row.doc_id", "expected_grade", "tail", "keep")


def op3_pack_lengths(spark: SparkSession, sf_dir: str) -> DataFrame:
    return packing.pack(table(spark, sf_dir, "documents"))


#: Rules (host, path, verdict) that op4 applies (fixed values).
URL_RULES = [
    ("com", "/", "allow"), ("example.com", "/en/", "block"), ("www.example.com", "/en/", "allow"), ("net", "/es/", "block"), ("net", "/fr/", "block"),
]


def op4_url_filter(spark: SparkSession, sf_dir: str) -> DataFrame:
    listed = spark.createDataFrame(URL_RULES, "host string, path string, verdict string")
    return urls.judge(table(spark, sf_dir, "pages"), listed)


def op8_license_scan(spark: SparkSession, sf_dir: str) -> DataFrame:
    return licenses.scan(table(spark, sf_dir, "documents"))


def op5_suffix_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return suffixes.report(table(spark, sf_dir, "documents"))


def op6_extendible_shards(spark: SparkSession, sf_dir: str) -> DataFrame:
    return sharding.shard(table(spark, sf_dir, "documents"), SHARD_LIMIT)


def op7_prefix_fingerprints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return fingerprints.compare(table(spark, sf_dir, "documents"))


def op9_simhash_classes(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash.classes(table(spark, sf_dir, "documents"))


def op10_multiprobe_neighbours(spark: SparkSession, sf_dir: str) -> DataFrame:
    return ann.neighbours(table(spark, sf_dir, "embeddings"))


def queries() -> dict[str, Callable[[SparkSession, str], DataFrame]]:
    return {
        "op1_mix_sources": op1_mix_sources,
        "op2_quality_grades": op2_quality_grades,
        "op3_pack_lengths": op3_pack_lengths,
        "op4_url_filter": op4_url_filter,
        "op8_license_scan": op8_license_scan,
        "op9_simhash_classes": op9_simhash_classes,
        "op7_prefix_fingerprints": op7_prefix_fingerprints,
        "op10_multiprobe_neighbours": op10_multiprobe_neighbours,
        "op5_suffix_dedup": op5_suffix_dedup,
        "op6_extendible_shards": op6_extendible_shards,
    }


def _permuted_sql(rounds: int, prime: int) -> str:
    """The permutation of mixing.permuted(), a step at a time: a walk goes on while it's outside of 0..n-1."""
    step = "select gid, place, step + 1 step, n, half, x >> half a, x & ((1::bigint << half) - 1) b, keys from walk join src using (gid) where step = 0 or x >= n"
    for i in range(rounds):
        t = f"((b + keys[{2 * i + 1}]) * (b + keys[{2 * i + 1}]) % {prime})"
        step = f"select * replace (b as a, xor(a, (({t} * (b + keys[{2 * i + 2}])) % {prime}) & ((1::bigint << half) - 1)) as b) from ({step})"
    return f"select gid, place, step, (a << half) | b x from ({step})"


_MIX_SQL = f"""
with recursive d as materialized (select row_number() over () rid, doc_id, source, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::bigint size,
    ('0x' || substr(sha1('mix7|' || coalesce(doc_id::varchar, '')), 1, 15))::bigint h from documents),
s as (select source, sum(size)::bigint s, row_number() over (order by source nulls last) i from d group by source),
w as (select *, case (i - 1) % 3 when 0 then 3.0::double when 1 then 1.0::double else 2.0::double end w from s),
o as (select *, 2.0::double * s / w cap, row_number() over (order by 2.0::double * s / w, i) k from w),
l as (select *, (1.5::double * (select sum(s)::bigint from s) - (sum(2 * s) over (order by k) - 2 * s)::double) / ((select sum(w) from w) - (sum(w) over (order by k) - w)) level from o),
f as (select level from l where cap >= level order by k limit 1),
t as (select source, s, i - 1 gid, coalesce(least(2.0::double * s, w * (select level from f)), 2.0::double * s) target from l),
size_ as (select greatest({mixing.BLOCK_WORDS}, (sum(floor(target)::bigint) + {mixing.BLOCKS - 1}) // {mixing.BLOCKS})::bigint bw from t),
src as materialized (select gid, s, floor(target)::bigint whole, bw, (2 * s + bw - 1) // bw - 1 n, (floor(target)::bigint + bw - 1) // bw quota,
    (select min(m) from range(1, 32) u(m) where (1::bigint << (2 * m)) >= (2 * s + bw - 1) // bw - 1) half,
    [('0x' || substr(sha1('7|' || gid || '|' || r), 1, 7))::bigint for r in range({2 * mixing.ROUNDS})] keys from t, size_),
walk as (select gid, unnest(range(0, least(quota, n))) place, 0 step, place x from src where n > 1 union all {_permuted_sql(mixing.ROUNDS, mixing.PRIME)}),
drawn as (select gid, place, x block from walk join src using (gid) where step > 0 and x < n
    union all select gid, place, place from (select gid, n, unnest(range(0, quota)) place from src) where n <= 1 or place >= n),
words as (select gid, block, bw, least(bw, whole - place * bw) words from drawn join src using (gid)),
p as (select d.*, s, target, gid, (sum(size) over (partition by d.source order by h, doc_id nulls first, size rows unbounded preceding) - size)::bigint before from d join t on d.source is not distinct from t.source),
passes as (select rid, p.gid gid, before + u.pass * p.s place_, p.size n_, bw from p join src using (gid), range(0, 2) u(pass) where size > 0),
pieces as (select *, unnest(range(place_ // bw, (place_ + n_ - 1) // bw + 1)) block from passes),
taken as (select rid, sum(greatest(0, least(place_ + n_, block * words.bw + words) - greatest(place_, block * words.bw)))::bigint taken from pieces join words using (gid, block) group by rid)
select doc_id, size, s source_size, target, coalesce(taken, 0)::bigint taken from p left join taken using (rid)
"""

_PACK_SQL = """
with recursive n as materialized (select doc_id, len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+'))::bigint n from documents),
pieces as materialized (select doc_id, start::bigint start, least(2048, n - start)::bigint length, ('0x' || substr(sha1('pack|' || coalesce(doc_id::varchar, '') || '|' || start), 1, 15))::bigint h from n, unnest(range(0, greatest(n, 1), 2048)) u(start)),
o as materialized (select row_number() over (order by length) j, length x, (sum(count(*)) over (order by length))::bigint mass, (sum(count(*) * length) over (order by length))::bigint words from pieces group by length),
dp as (select 1 k, j, x * mass - words cost, [x] path from o
    union all select k + 1, j, first(cost order by cost, s, i), first(path order by cost, s, i) from (
        select dp.k k, b.j j, dp.j i, (dp.j < b.j)::int s, case when dp.j = b.j then dp.cost else dp.cost + b.x * (b.mass - a.mass) - (b.words - a.words) end cost,
            case when dp.j = b.j then path else list_append(path, b.x) end path
        from dp join o a on a.j = dp.j join o b on b.j >= dp.j where dp.k < least(8, (select count(*) from o))) group by k, j),
ends as (select unnest(path) e from dp where k = least(8, (select count(*) from o)) and j = (select max(j) from o)),
placed as (select doc_id, start, length, h, (select min(e) from ends where e >= length)::bigint bucket from pieces),
ranked as (select *, row_number() over (partition by bucket order by h, doc_id nulls first, start) - 1 r, greatest(1, 65536 // greatest(bucket, 1)) each_ from placed)
select doc_id, (start // 2048)::int piece, start, length, bucket, (r // each_)::bigint batch, (r % each_)::bigint slot, bucket - length padding from ranked
"""

_URL_RULES_SQL = ", ".join(f"('{h}', '{p}', '{v}')" for h, p, v in URL_RULES)
_URL_SQL = f"""
with u as (select page_id, case when contains(url, '://') then substr(url, strpos(url, '://') + 3) else '' end rest from pages),
v as (select page_id, translate(regexp_extract(rest, '^[^/?#]*'), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') host, regexp_extract(rest, '^[^/?#]*(/[^?#]*)', 1) path from u),
r(rhost, rpath, verdict) as (values {_URL_RULES_SQL}),
m as (select host, path, arg_max(rhost || rpath, length(rhost || rpath)) rule, arg_max(verdict, length(rhost || rpath)) verdict
    from (select distinct host, path from v) join r on (host = rhost or ends_with(host, '.' || rhost)) and starts_with(path, rpath) group by host, path)
select page_id, v.host host, v.path path, rule, coalesce(verdict, 'allow') verdict from v left join m on v.host = m.host and v.path = m.path
"""

_DEDUP_SQL = """
with d as (select doc_id, hex(encode(coalesce(text, ''))) x from documents),
n as (select *, length(x) // 2 n from d),
w as (select doc_id, p, md5(substr(x, 2 * p + 1, 200)) k from n, unnest(range(0, greatest(n - 99, 0))) u(p)),
g as (select doc_id, p from (select doc_id, p, row_number() over (partition by k order by doc_id, p) i from w) where i > 1),
b as (select doc_id, p, coalesce(p > lag(p) over (partition by doc_id order by p) + 100, true)::int new from g),
r as (select doc_id, sum(new) over (partition by doc_id order by p) run, p from b),
runs as (select doc_id, run, min(p) lo, max(p) + 100 hi from r group by 1, 2),
gaps as (select doc_id, lo, hi, coalesce(lag(hi) over (partition by doc_id order by lo), 0) since from runs),
per as (select doc_id, sum(hi - lo)::bigint n_removed, count(*) n_spans, max(hi) tail from runs group by doc_id),
kept as (select gaps.doc_id doc_id, string_agg(substr(x, 2 * since + 1, 2 * (lo - since)), '' order by lo) k from gaps join n on n.doc_id = gaps.doc_id group by gaps.doc_id)
select n.doc_id doc_id, n::bigint n_bytes, coalesce(n_removed, 0) n_removed, coalesce(n_spans, 0) n_spans, sha256(unhex(coalesce(k, '') || substr(x, 2 * coalesce(tail, 0) + 1))) kept_sha256
from n left join per on per.doc_id = n.doc_id left join kept on kept.doc_id = n.doc_id
"""

_SHARD_SQL = f"""
with d as (select doc_id, strlen(coalesce(text, ''))::bigint n_bytes, ('0x' || substr(sha1('shard|' || coalesce(doc_id::varchar, '')), 1, 15))::bigint h from documents),
l as (select d.*, depth::int depth, h >> (60 - depth)::int prefix from d, unnest(range(0, 61)) u(depth)),
s as (select *, (sum(n_bytes) over (partition by depth, prefix))::bigint shard_bytes from l),
m as (select *, row_number() over (partition by doc_id, h order by depth) k from s where shard_bytes <= {SHARD_LIMIT} or depth = 60)
select doc_id, n_bytes, depth, substr(to_base(h, 2, 60), 1, depth) shard, shard_bytes, shard_bytes > {SHARD_LIMIT} oversized from m where k = 1
"""


def oracle_sql() -> dict[str, str]:
    """The others have no SQL form (fits, XXH64, polynomial hashes, rule banks, projections); tests
    compare them with brute force."""
    return {"op1_mix_sources": _MIX_SQL, "op3_pack_lengths": _PACK_SQL, "op4_url_filter": _URL_SQL, "op5_suffix_dedup": _DEDUP_SQL, "op6_extendible_shards": _SHARD_SQL}
