"""The queries op1 to op10: each operator over its whole table, as the digest its contract names; and SQL where it can say the same."""

from __future__ import annotations

from collections.abc import Callable

from lexdep import _tokenizer_assets
from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from lexdep.functions.durable import cut
from lexdep.llm import byte_bpe, byte_sharding, language_id, license_scans, quality_rules, simhash_dedup, source_mixing, syncmer_prints, toxicity, url_filters


def _table(spark: SparkSession, sf_dir: str, name: str) -> DataFrame:
    return spark.read.parquet(f"{sf_dir}/{name}.parquet")


def op1_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    return quality_rules.judge(docs, quality_rules.fit(docs, _table(spark, sf_dir, "labels")))


def op2_url_filters(spark: SparkSession, sf_dir: str) -> DataFrame:
    return url_filters.filter_urls(_table(spark, sf_dir, "pages"))


def op3_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    fold = language_id.held_out(F.col("doc_id"))
    found = language_id.predict(docs, language_id.fit(docs.where(~fold)))
    return found.select("doc_id", fold.alias("held_out"), "lang_pred", "score")


def op4_source_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    sized = cut(source_mixing.sized_rows(_table(spark, sf_dir, "documents")))
    return source_mixing.mix(sized, source_mixing.plan(sized)).drop("draws", "block", "shards")


def op5_toxicity(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = _table(spark, sf_dir, "documents")
    fold = language_id.held_out(F.col("doc_id"), toxicity.FOLDS, toxicity.HELD_OUT)
    model = toxicity.fit(docs, _table(spark, sf_dir, "labels").where(~fold))
    return toxicity.score(docs, model).select("doc_id", fold.alias("held_out"), "score", "predicted")


def op6_license_scans(spark: SparkSession, sf_dir: str) -> DataFrame:
    return license_scans.scan_licenses(_table(spark, sf_dir, "documents"))


def op7_syncmer_prints(spark: SparkSession, sf_dir: str) -> DataFrame:
    return syncmer_prints.fingerprints(_table(spark, sf_dir, "documents"))


def op8_simhash_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    return simhash_dedup.near_duplicates(_table(spark, sf_dir, "documents"))


def op9_byte_sharding(spark: SparkSession, sf_dir: str) -> DataFrame:
    return byte_sharding.shard(_table(spark, sf_dir, "documents"))


def op10_byte_bpe(spark: SparkSession, sf_dir: str) -> DataFrame:
    vocabulary = byte_bpe.read_vocabulary(_tokenizer_assets.path("byte_bpe_50k.tiktoken"), _tokenizer_assets.PATTERN)
    return byte_bpe.encode_digest(_table(spark, sf_dir, "documents"), vocabulary)


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    f.__name__: f
    for f in (op1_quality_rules, op2_url_filters, op3_language_id, op4_source_mixing, op5_toxicity, op6_license_scans, op7_syncmer_prints, op8_simhash_dedup, op9_byte_sharding, op10_byte_bpe)
}

def _markov_levels() -> str:
    """Chances of grams of 2 to ORDER + 1 characters, each level from the one below."""
    strength = f"{url_filters.STRENGTH}::double"
    level = """l{k} as (
  select g.gram, g.c1, g.c0, (g.n1 + {s} * low.p1) / (ctx.c1 + {s}) as p1, (g.n0 + {s} * low.p0) / (ctx.c0 + {s}) as p0,
         ln((g.n1 + {s} * low.p1) / (ctx.c1 + {s}) / low.p1) - ln((g.n0 + {s} * low.p0) / (ctx.c0 + {s}) / low.p0)
         - (ln({s} / (ctx.c1 + {s})) - ln({s} / (ctx.c0 + {s}))) as step
  from known g join l{j} low on low.gram = substr(g.gram, 2) join known ctx on ctx.gram = left(g.gram, {j}) where length(g.gram) = {k})"""
    return ",\n".join(level.format(k=k, j=k - 1, s=strength) for k in range(2, url_filters.ORDER + 2))


def _op2_sql() -> str:
    fits = [f"({i}, '{r.name}', '{r.verdict}', '{r.host}', '{r.path}')" for i, r in enumerate(url_filters.RULES)]
    s, deepest = f"{url_filters.STRENGTH}::double", url_filters.ORDER + 1
    return rf"""
with rules(i, rule, decided, rule_host, rule_path) as (values {", ".join(fits)}),
parts as (
  select row_number() over () as r, page_id, url,
         coalesce(translate(regexp_extract(url, '(?s)^.*?://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '') as host,
         coalesce(regexp_extract(url, '(?s)^.*?://[^/?#]*([^?#]*)', 1), '') as path,
         regexp_replace(regexp_replace(lower(coalesce(url, '')), '[0-9]', '0', 'g'), '[^a-z0/.?-]', '_', 'g') || '{url_filters.END}' as text
  from pages),
fitting as (
  select r, arg_max(rule, length(rule)) as rule, arg_max(decided, length(rule)) as decided
  from parts, rules where (host = rule_host or ends_with(host, '.' || rule_host)) and starts_with(path, rule_path) group by r),
judged as (select p.*, f.rule, f.decided from parts p left join fitting f using (r)),
starts as (select r, text, decided, unnest(range(1, length(text) + 1)) as pos from judged where decided is not null),
pieces as (select *, unnest(range(1, least({deepest}, length(text) - pos + 1) + 1)) as len from starts),
counts as (
  select substr(text, pos, len) as gram, count(*) filter (decided = 'allow') as n1, count(*) filter (decided <> 'allow') as n0 from pieces group by all),
contexts as (select left(gram, length(gram) - 1) as gram, sum(n1) as c1, sum(n0) as c0 from counts where length(gram) > 1 group by all),
known as (select gram, n1, n0, coalesce(c1, 0)::double as c1, coalesce(c0, 0)::double as c0 from counts left join contexts using (gram)),
totals as (select sum(n1)::double as t1, sum(n0)::double as t0 from counts where length(gram) = 1),
l1 as (
  select gram, c1, c0, p1, p0, ln(p1) - ln(p0) as step
  from (select gram, c1, c0, (n1 + {s} / {len(url_filters.CLASSES) + 1}) / (t1 + {s}) as p1, (n0 + {s} / {len(url_filters.CLASSES) + 1}) / (t0 + {s}) as p0
        from known, totals where length(gram) = 1)),
{_markov_levels()},
ratios as (
  select gram, round(step + case when c1 > 0 or c0 > 0 then ln({s} / (c1 + {s})) - ln({s} / (c0 + {s})) else 0 end, 9)::decimal(28, 9) as value
  from ({" union all ".join(f"from l{k}" for k in range(1, deepest + 1))})),
urls as (select url, text, min(decided) as decided from judged where url is not null group by all),
url_starts as (select url, text, unnest(range(1, length(text) + 1)) as pos from urls),
url_pieces as (select *, unnest(range(1, least({deepest}, length(text) - pos + 1) + 1)) as len from url_starts),
scores as (
  select url, coalesce(sum(value)::double, 0) / max(length(text)) as score
  from (select url, text, substr(text, pos, len) as gram from url_pieces) left join ratios using (gram) group by url),
spread as (
  select avg(score) filter (decided = 'allow') as m1, stddev_pop(score) filter (decided = 'allow') as d1,
         avg(score) filter (decided = 'block') as m0, stddev_pop(score) filter (decided = 'block') as d0
  from scores join urls using (url)),
bound as (select case when d1 + d0 > 0 then (m1 * d0 + m0 * d1) / (d1 + d0) else (m1 + m0) / 2 end as bound from spread)
select page_id, host, path, rule, coalesce(decided, case when bound is null or coalesce(score, 0) >= bound then 'allow' else 'block' end) as verdict,
       case when bound is null then 0::double else coalesce(score, 0)::double end as score
from judged left join scores using (url), bound
"""


def _op9_sql() -> str:
    """The law in one window order over all rows. CRC-32 goes byte by byte, with a table made from its polynomial."""
    shards, together = byte_sharding.SHARDS, byte_sharding.TOGETHER
    return f"""
with crc_table as (
  select list(list_reduce(list_prepend(i, range(8)), lambda c, k: case when (c & 1) = 1 then xor(c >> 1, 3988292384) else c >> 1 end) order by i) as steps
  from range(256) r(i)),
sized as (
  select doc_id, strlen(coalesce(text, '')) + {byte_sharding.ROW_OVERHEAD} as size, regexp_extract_all(hex(encode(coalesce(text, ''))), '..') as bytes,
         ('0x' || left(md5(coalesce(text, '')), {byte_sharding.TEXT_DIGITS}))::bigint as h, ('0x' || left(md5(coalesce(doc_id::varchar, '')), {byte_sharding.SALT_DIGITS}))::bigint as salt
  from documents),
checked as (
  select doc_id, size, h, salt,
         xor(4294967295, list_reduce(list_prepend(4294967295::bigint, list_transform(bytes, lambda b: ('0x' || b)::bigint)), lambda c, b: xor(c >> 8, steps[(xor(c, b) & 255) + 1]))) as text_crc32
  from sized, crc_table),
placed as (select *, row_number() over (order by h, salt, doc_id nulls first) as place, sum(size) over () as all_bytes, sum(size) over (partition by h) as text_bytes from checked),
middles as (select *, sum(size) over (order by place) - size as own_before from placed),
starts as (select *, min(own_before) over (partition by h) as text_before from middles),
dealt as (
  select *, least((case when text_bytes > all_bytes / {shards}::double * {together}::double then 2 * own_before + size else 2 * text_before + text_bytes end) * {shards} // (2 * all_bytes), {shards - 1}) as shard
  from starts)
select doc_id, size::bigint as size, text_crc32::bigint as text_crc32, 'bytes' as law, shard::int as shard,
       (row_number() over (partition by shard order by place) - 1)::bigint as slot, null::int as grown_shard
from dealt
"""


ORACLE_SQL: dict[str, str] = {
    "op2_url_filters": _op2_sql(),
    "op9_byte_sharding": _op9_sql(),
    "op4_source_mixing": r"""
with sized as (
  select doc_id, source, coalesce(len(regexp_extract_all(text, '[^\x20\x09-\x0D]+')), 0) as size,
         ('0x' || substr(md5('11-' || coalesce(doc_id::varchar, 'null-' || md5(coalesce(text, '')))), 1, 10))::bigint as k
  from documents),
per_source as (
  select source, sum(size)::bigint as source_size, [3, 1, 2][((row_number() over (order by source nulls last) - 1) % 3 + 1)::int] as weight,
         row_number() over (order by source nulls last) as place
  from sized group by source),
levels as (
  select *, 1.5 * sum(source_size) over () - coalesce(sum(2 * source_size) over fill, 0)::double as room,
         sum(weight) over () - coalesce(sum(weight) over fill, 0) as left_weight, row_number() over (order by 2 * source_size / weight, place) as step
  from per_source window fill as (order by 2 * source_size / weight, place rows between unbounded preceding and 1 preceding)),
first_open as (
  select room, left_weight, step from levels where not (weight * room::double / left_weight::double >= 2 * source_size) order by step limit 1),
goals as (
  select l.source, l.source_size,
         case when o.step is null or l.step < o.step then 2.0::double * l.source_size else l.weight * o.room::double / o.left_weight::double end as target
  from levels l left join first_open o on true),
quotas as (
  select *, case when source_size = 0 then 0 else floor(target / source_size) end as copies from goals),
placed as (
  select s.doc_id, s.size, q.source_size, q.target, q.copies, q.target - q.copies * q.source_size as rest,
         sum(s.size) over (partition by s.source order by s.k) - sum(s.size) over (partition by s.source, s.k) / 2.0 as middle
  from sized s join quotas q on s.source is not distinct from q.source)
select doc_id, size::bigint as size, source_size, target::double as target,
       (size * (copies + case when copies < 2 and rest > 0 and middle <= rest then 1 else 0 end))::bigint as taken
from placed
""",
}
