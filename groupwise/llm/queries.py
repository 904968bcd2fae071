"""Registered queries of the training-data operators, and the SQL of those that SQL can express."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession
from pyspark.sql import functions as F

from . import bwtdedup, chaining, decontam, langid, linededup, mixing, pii, quality, secrets, simhash, spans
from .common import WORD, table, text_or_empty


def op1_fuzzy_passages(spark: SparkSession, sf_dir: str) -> DataFrame:
    return chaining.passages(table(spark, sf_dir, "documents"))


def op2_substring_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    left = bwtdedup.dedup_substrings(table(spark, sf_dir, "documents"))
    return left.select("doc_id", "n_bytes", "n_removed", "n_spans", F.sha2("text", 256).alias("kept_sha256"))


def op3_personal_data(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = pii.scan(table(spark, sf_dir, "documents"))
    base = F.col("base")
    every = F.concat(spans.small(base), spans.small(F.col("found")))
    return found.select(
        "doc_id", *[spans.count(base, k).alias(f"n_{k}") for k in pii.KINDS],
        F.sha2(spans.joined(base), 256).alias("base_sha256"), spans.joined(every).alias("spans"),
        F.size("found").cast("long").alias("n_context"),
    )


def op4_secrets(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = secrets.scan(table(spark, sf_dir, "documents"))
    base = F.col("base")
    every = F.array_sort(F.concat(spans.by_start(base), spans.by_start(F.col("found"))))
    return found.select(
        "doc_id", *[spans.count(base, k).alias(f"n_{k}") for k in secrets.KINDS],
        F.sha2(spans.joined(base), 256).alias("base_sha256"), spans.joined(every).alias("spans"),
        F.size("found").cast("long").alias("n_markov"),
    )


def _base(spark: SparkSession, sf_dir: str, module) -> DataFrame:
    """The spans of the fixed formats alone, which SQL can express."""
    d = table(spark, sf_dir, "documents").select("doc_id", module.base_spans(text_or_empty()).alias("base"))
    return d.select("doc_id", *[spans.count(F.col("base"), k).alias(f"n_{k}") for k in module.KINDS], F.sha2(spans.joined(F.col("base")), 256).alias("base_sha256"))


def personal_data_formats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _base(spark, sf_dir, pii)


def secret_formats(spark: SparkSession, sf_dir: str) -> DataFrame:
    return _base(spark, sf_dir, secrets)


def mixing_targets(spark: SparkSession, sf_dir: str) -> DataFrame:
    """The targets of the mix, source by source."""
    sizes = table(spark, sf_dir, "documents").select(
        F.col("source").alias("_gw_source"), F.regexp_count(text_or_empty(), F.lit(WORD)).cast("long").alias("size")
    )
    return mixing.source_targets(sizes).select(F.col("_gw_source").alias("source"), "source_size", F.round("target", 3).alias("target"))


def op5_language_id(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents")
    prototypes = langid.train(docs.where(~langid.held_out()))
    return langid.predict(docs.select("doc_id", "text"), prototypes).select(
        "doc_id", langid.held_out().alias("held_out"), "lang_pred", "score", "margin"
    )


def op6_line_dedup(spark: SparkSession, sf_dir: str) -> DataFrame:
    docs = table(spark, sf_dir, "documents").select("doc_id", "text")
    return linededup.dedup_lines(docs).select(
        "doc_id", F.col("ld_n_lines").alias("n_lines"), F.col("ld_n_dropped").alias("n_dropped"),
        F.sha2("text", 256).alias("kept_sha256"),
    )


def op7_decontamination(spark: SparkSession, sf_dir: str) -> DataFrame:
    found = decontam.matches(table(spark, sf_dir, "documents").select("doc_id", "text"), table(spark, sf_dir, "benchmark"))
    return found.select(
        "doc_id", "n_words", F.size("hit").cast("long").alias("n_hit"), F.size("items").cast("long").alias("n_items"),
        F.sha2(F.array_join("items", ","), 256).alias("items_sha256"), (F.size("hit") > 0).alias("contaminated"),
    )


def op8_quality_rules(spark: SparkSession, sf_dir: str) -> DataFrame:
    return quality.judge(table(spark, sf_dir, "documents"))


def op9_simhash(spark: SparkSession, sf_dir: str) -> DataFrame:
    groups = simhash.near_groups(table(spark, sf_dir, "documents"))
    return groups.select("doc_id", simhash.hex_of(F.col("fp")).alias("fingerprint"), "component_id")


def op10_mixing(spark: SparkSession, sf_dir: str) -> DataFrame:
    m = mixing.mix(table(spark, sf_dir, "documents"))
    return m.select("doc_id", "size", "source_size", "target", (F.col("copies") * F.col("size")).alias("taken"), F.col("copies").cast("long").alias("copies"))


QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_fuzzy_passages": op1_fuzzy_passages,
    "op2_substring_dedup": op2_substring_dedup,
    "op3_personal_data": op3_personal_data,
    "op4_secrets": op4_secrets,
    "op5_language_id": op5_language_id,
    "op6_line_dedup": op6_line_dedup,
    "op7_decontamination": op7_decontamination,
    "op8_quality_rules": op8_quality_rules,
    "op9_simhash": op9_simhash,
    "op10_mixing": op10_mixing,
    "personal_data_formats": personal_data_formats,
    "secret_formats": secret_formats,
    "mixing_targets": mixing_targets,
}

_UP, _LOW = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
_BLANK = "' '||chr(9)||chr(10)||chr(11)||chr(12)||chr(13)"

def _formats(kinds: list[tuple[str, str, str]], order: str) -> str:
    """Matches of each kind's pattern with their places: marked, split at the marks, and summed up."""
    parts = " union all ".join(
        f"select doc_id, '{k}' as kind, {i} as ord, string_split(regexp_replace(t, '{pattern}', chr(1) || '\\0' || chr(1), 'g'), chr(1)) as ps from d"
        for i, (k, pattern, _) in enumerate(kinds)
    )
    valid = " or ".join(f"kind = '{k}' and ({test})" for k, _, test in kinds)
    counts = ", ".join(f"(count(*) filter (where kind = '{k}'))::bigint as n_{k}" for k, _, _ in kinds)
    return f"""
with d as (select doc_id, translate(coalesce(text, ''), chr(1), chr(2)) as t from documents),
p as ({parts}),
e as (select doc_id, kind, ord, unnest(ps) as x, generate_subscripts(ps, 1) as i from p where len(ps) > 1),
s as (select *, sum(length(x)) over (partition by doc_id, kind order by i) - length(x) as a from e),
m as (select doc_id, kind, ord, x, a::bigint as a, (a + length(x))::bigint as b, regexp_replace(x, '[^0-9]', '', 'g') as g from s where i % 2 = 0),
f as (select * from m where {valid})
select d.doc_id, {counts}, sha256(coalesce(string_agg(kind || ':' || a || ':' || b, ',' order by {order}), '')) as base_sha256
from d left join f using (doc_id) group by d.doc_id"""


_LUHN = """length(g) between 13 and 19 and list_sum(list_transform(range(1, length(g) + 1), lambda i:
  case when (length(g) - i) % 2 = 0 then substr(g, i, 1)::int when substr(g, i, 1)::int > 4 then 2 * substr(g, i, 1)::int - 9 else 2 * substr(g, i, 1)::int end)) % 10 = 0"""

ORACLE: dict[str, str] = {
    "personal_data_formats": _formats(
        [
            ("email", r"[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+", "true"),
            ("ip", r"[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)", "len(list_filter(string_split(x, '.'), lambda v: coalesce(try_cast(v as bigint), 256) > 255)) = 0"),
            ("card", r"[0-9]([\x20-]?[0-9])+", _LUHN),
            ("phone", r"\+[0-9][\x20().0-9-]+[0-9]", "length(g) between 9 and 15"),
        ],
        "ord, a",
    ),
    "secret_formats": _formats(
        [
            ("assign", r"""(?i:password|passwd|secret|token|api_?key)["'']?\x20*[:=]\x20*["'']?[A-Za-z0-9+/_.=-]+""",
             r"""length(regexp_replace(x, '^(?i:password|passwd|secret|token|api_?key)["'']?\x20*[:=]\x20*["'']?', '')) >= 8"""),
            ("access", "AKIA[A-Z0-9]+", "length(x) >= 16"),
            ("hex", "[0-9a-f]+", "length(x) >= 32"),
        ],
        "a, ord",
    ),
    "mixing_targets": f"""
with recursive src as (
  select source, sum(len(regexp_extract_all(coalesce(text, ''), '[^\\x20\\x09-\\x0D]+')))::bigint as size from documents group by 1),
w as (select source, size, [3.0, 1.0, 2.0][((row_number() over (order by source collate c nulls last) - 1) % 3 + 1)::int]::double as w from src),
lvl as (
  select *, (1.5 * sum(size) over () - coalesce(sum(2.0 * size) over (order by 2.0 * size / w, source nulls last rows between unbounded preceding and 1 preceding), 0))
    / sum(w) over (order by 2.0 * size / w, source nulls last rows between current row and unbounded following) as level from w),
top as (select max(level) filter (where level < 2.0 * size / w) as l from lvl)
select source, size as source_size, round(case when l is null or 2.0 * size / w <= l then 2.0 * size else w * l end, 3) as target from lvl, top""",
    "op2_substring_dedup": """
with d as (select doc_id, hex(encode(coalesce(text, ''))) as h from documents),
w as (select doc_id, i, md5(substr(h, 2 * i + 1, 200)) as s from (select doc_id, h, unnest(range(0, len(h) // 2 - 99)) as i from d)),
gone as (select doc_id, i from (select doc_id, i, row_number() over (partition by s order by doc_id, i) as n from w) where n > 1),
marked as (select doc_id, i, case when i <= lag(i) over (partition by doc_id order by i) + 100 then 0 else 1 end as fresh from gone),
numbered as (select doc_id, i, sum(fresh) over (partition by doc_id order by i) as run from marked),
runs as (select doc_id, min(i) as a, max(i) + 100 as b from numbered group by doc_id, run),
cuts as (
  select doc_id, coalesce(lag(b) over (partition by doc_id order by a), 0) as from_, a as to_ from runs
  union all
  select d.doc_id, coalesce(m.b, 0), len(h) // 2 from d left join (select doc_id, max(b) as b from runs group by doc_id) m using (doc_id)),
kept as (
  select doc_id, string_agg(substr(h, 2 * from_ + 1, 2 * (to_ - from_)), '' order by from_) as k
  from cuts join d using (doc_id) group by doc_id),
total as (select doc_id, sum(b - a)::bigint as gone, count(*)::bigint as n from runs group by doc_id)
select doc_id, (len(h) // 2)::bigint as n_bytes, coalesce(gone, 0)::bigint as n_removed, coalesce(n, 0)::bigint as n_spans,
       sha256(from_hex(coalesce(k, ''))) as kept_sha256
from d left join kept using (doc_id) left join total using (doc_id)""",
    "op6_line_dedup": f"""
with lines as (
  select doc_id, unnest(string_split(coalesce(text, ''), chr(10))) as line,
         unnest(range(len(string_split(coalesce(text, ''), chr(10))))) as pos
  from documents),
keyed as (select *, translate(trim(line, {_BLANK}), '{_UP}', '{_LOW}') as k from lines),
common as (
  select k, max(doc_id) as last from keyed where length(k) >= 20
  group by k having count(distinct doc_id) >= 3),
marked as (
  select keyed.*, common.k is not null and doc_id <> last as gone
  from keyed left join common on keyed.k = common.k)
select doc_id, count(*)::bigint as n_lines, (count(*) filter (where gone))::bigint as n_dropped,
       sha256(coalesce(string_agg(line, chr(10) order by pos) filter (where not gone), '')) as kept_sha256
from marked group by doc_id""",
    "op7_decontamination": rf"""
with words as (
  select doc_id, regexp_extract_all(translate(coalesce(text, ''), '{_UP}', '{_LOW}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w
  from documents),
items as (
  select item_id, regexp_extract_all(translate(coalesce(text, ''), '{_UP}', '{_LOW}'), '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+') as w
  from benchmark),
iw as (
  select distinct item_id, least(10, len(w)) as n,
         array_to_string(w[i:i + least(10, len(w)) - 1], ' ') as win
  from (select *, unnest(range(1, len(w) - least(10, len(w)) + 2)) as i from items where len(w) > 0)),
sizes as (select distinct n from iw),
dw as (
  select doc_id, i, sizes.n, array_to_string(w[i:i + sizes.n - 1], ' ') as win
  from (select *, unnest(range(1, len(w) + 1)) as i from words), sizes
  where i + sizes.n - 1 <= len(w)),
found as (select doc_id, i, dw.n, item_id from dw join iw on dw.win = iw.win and dw.n = iw.n),
hits as (
  select doc_id, count(distinct p)::bigint as n_hit
  from (select doc_id, unnest(range(i, i + n)) as p from found) group by doc_id),
its as (
  select doc_id, count(*)::bigint as n_items, string_agg(s, ',' order by s) as s
  from (select distinct doc_id, item_id::varchar as s from found) group by doc_id)
select words.doc_id, len(w)::bigint as n_words, coalesce(n_hit, 0)::bigint as n_hit, coalesce(n_items, 0)::bigint as n_items,
       sha256(coalesce(s, '')) as items_sha256, n_hit is not null as contaminated
from words left join hits using (doc_id) left join its using (doc_id)""",
    "op8_quality_rules": rf"""
with d as (
  select doc_id, source, coalesce(text, '') as t,
         list_filter(regexp_split_to_array(coalesce(text, ''), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w
  from documents),
grams as (
  select doc_id, i, array_to_string(w[i:i + 4], ' ') as g
  from (select doc_id, w, unnest(range(1, len(w) - 3)) as i from d)),
twice as (select doc_id, i from (select *, count(*) over (partition by doc_id, g) as c from grams) where c > 1),
rep as (select doc_id, count(distinct p)::bigint as n from (select doc_id, unnest(range(i, i + 5)) as p from twice) group by doc_id),
lines as (
  select doc_id, source, md5(t) as th, line, translate(trim(line, {_BLANK}), '{_UP}', '{_LOW}') as k,
         len(regexp_extract_all(line, '[^\x20\x09-\x0D]+')) as nw
  from (select *, unnest(string_split(t, chr(10))) as line from d)
  where trim(line, {_BLANK}) <> ''),
dups as (select doc_id, (count(*) - count(distinct line))::bigint as n from lines group by doc_id),
hosts as (select source, count(distinct md5(t)) as n_texts from d group by source),
common as (
  select l.source, k from (select source, k, count(distinct th) as n from lines group by source, k) l
  join hosts h on l.source is not distinct from h.source
  where n >= 20 and 100 * n > n_texts),
lost as (
  select doc_id, sum(nw)::bigint as n from lines join common on lines.source is not distinct from common.source and lines.k = common.k
  group by doc_id),
s as (
  select d.doc_id, len(w)::bigint as n_words, length(array_to_string(w, ''))::bigint as word_chars,
         len(regexp_extract_all(t, '[#*$%&|<>]'))::bigint as n_symbols,
         coalesce(dups.n, 0)::bigint as n_dup_lines, coalesce(rep.n, 0)::bigint as n_repeat_words, coalesce(lost.n, 0) as lost
  from d left join rep using (doc_id) left join dups using (doc_id) left join lost using (doc_id)),
b as (select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from s)
select doc_id, n_words, word_chars, n_symbols, n_dup_lines, n_repeat_words, base_failed,
       (case when base_failed then 0 else lost end)::bigint as n_common_words,
       not base_failed and 100 * (n_words - lost) >= 30 * n_words as kept
from b""",
}
