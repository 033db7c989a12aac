"""Queries of this package by name, and DuckDB SQL for those that SQL can express."""

from __future__ import annotations

from . import bpe_codec, kneser_ney, length_buckets, media, near_duplicates, ordinal_quality, pii, quality_rules, substring_dedup, token_counts


def _pipeline(spark, sf_dir):
    import corpus_pipeline

    return corpus_pipeline.run(spark, sf_dir)


def _part(query, *columns):
    """The columns of an operator's result that SQL can express (its whole result is in the operator's own query)."""
    return lambda spark, sf_dir: query(spark, sf_dir).select(*columns)


def queries() -> dict:
    return {
        "op1_pii": pii.op1_pii,
        "op2_media_columns": media.op2_media_columns,
        "op3_quality_rules": quality_rules.op3_quality_rules,
        "op4_near_duplicates": near_duplicates.op4_near_duplicates,
        "op5_bpe_codec": bpe_codec.op5_bpe_codec,
        "op6_length_buckets": length_buckets.op6_length_buckets,
        "op7_substring_dedup": substring_dedup.op7_substring_dedup,
        "op8_kneser_ney": kneser_ney.op8_kneser_ney,
        "op9_token_counts": token_counts.op9_token_counts,
        "op10_ordinal_quality": ordinal_quality.op10_ordinal_quality,
        "pipeline": _pipeline,
        "contract_pii_counts": _part(pii.op1_pii, "doc_id", "n_email", "n_ip", "n_card", "n_phone"),
        "contract_media_sizes": _part(media.op2_media_columns, "doc_id", "n_bytes", "payload_bytes"),
        "contract_quality_counts": _part(quality_rules.op3_quality_rules, "doc_id", "n_words", "word_chars", "n_symbols", "n_dup_lines", "n_repeat_words", "base_failed"),
        "contract_decoded_texts": _part(bpe_codec.op5_bpe_codec, "doc_id", "decoded_sha256"),
        "contract_packed_lengths": _part(length_buckets.op6_length_buckets, "doc_id", "n_tokens"),
        "contract_model_tokens": _part(kneser_ney.op8_kneser_ney, "doc_id", "n_tokens"),
        "contract_counted_bytes": _part(token_counts.op9_token_counts, "doc_id", "n_bytes"),
    }


_WORDS = r"list_filter(regexp_split_to_array({text}, '[\x20\x09-\x0D]+'), lambda x: x <> '')"
_LOWER = "translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

NEAR_DUPLICATES_SQL = f"""
with recursive d as (select doc_id, {_WORDS.format(text=_LOWER)} ws from documents),
s as (
  select distinct doc_id, sh from (
    select doc_id, array_to_string(ws[i:i + 4], ' ') sh from (select doc_id, ws, unnest(range(1, len(ws) - 3)) i from d where len(ws) >= 5)
    union all select doc_id, array_to_string(ws, ' ') from d where len(ws) between 1 and 4)),
n as (select doc_id, count(*) n from s group by doc_id),
p as (select a.doc_id a, b.doc_id b, count(*) shared from s a join s b on a.sh = b.sh and a.doc_id < b.doc_id group by all),
l as (select a, b from p join n x on x.doc_id = a join n y on y.doc_id = b where 100 * shared >= 85 * (x.n + y.n - shared)),
e as (select a, b from l union all select b, a from l),
r as (select distinct a node, a root from e union select e.b, r.root from r join e on e.a = r.node),
c as (select node, min(root) root from r group by node)
select d.doc_id, coalesce(n.n, 0)::bigint n_shingles, coalesce(c.root, d.doc_id)::bigint component_id, coalesce(c.root, d.doc_id) = d.doc_id kept
from d left join n using (doc_id) left join c on c.node = d.doc_id
"""

SUBSTRING_DEDUP_SQL = f"""
with d as (select doc_id, {_WORDS.format(text="coalesce(text, '')")} ws from documents),
k as (select doc_id, i, array_to_string(ws[i:i + 19], ' ') k from (select doc_id, ws, unnest(range(1, len(ws) - 18)) i from d where len(ws) >= 20)),
m as (select doc_id, i from (select doc_id, i, row_number() over (partition by k order by doc_id, i) r from k) where r > 1),
c as (select distinct doc_id, j from (select doc_id, unnest(range(i, i + 20)) j from m)),
w as (select doc_id, unnest(ws) word, unnest(range(1, len(ws) + 1)) j from d),
t as (select doc_id, string_agg(word, ' ' order by j) t, count(*) n from w anti join c using (doc_id, j) group by doc_id)
select d.doc_id, len(ws)::bigint n_words, (len(ws) - coalesce(t.n, 0))::bigint n_removed, sha256(coalesce(t.t, '')) kept_sha256
from d left join t using (doc_id)
"""


_TEXT = "coalesce(text, '')"
_BYTES = f"octet_length(encode({_TEXT}))"
_LUHN = "list_sum(list_transform(range(1, len(d) + 1), lambda i: case when i % 2 = 1 then substr(reverse(d), i, 1)::int when substr(reverse(d), i, 1)::int < 5 then 2 * substr(reverse(d), i, 1)::int else 2 * substr(reverse(d), i, 1)::int - 9 end)) % 10 = 0"

PII_COUNTS_SQL = rf"""
with t as (select doc_id, {_TEXT} t from documents),
c as (select doc_id, list_transform(regexp_extract_all(t, '[0-9]([ -]?[0-9])+'), lambda x: regexp_replace(x, '[ -]', '', 'g')) ds from t),
card as (select doc_id, count(*) n from (select doc_id, unnest(ds) d from c) where len(d) between 12 and 19 and {_LUHN} group by doc_id)
select t.doc_id,
  len(regexp_extract_all(t, '[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(\.[A-Za-z0-9-]+)+'))::bigint n_email,
  len(list_filter(regexp_extract_all(t, '[0-9]+(\.[0-9]+)(\.[0-9]+)(\.[0-9]+)'), lambda x: list_max(list_transform(string_split(x, '.'), lambda p: coalesce(try_cast(p as hugeint), 999))) <= 255))::bigint n_ip,
  coalesce(card.n, 0)::bigint n_card,
  len(list_filter(regexp_extract_all(t, '\+[0-9][ ().0-9-]+[0-9]'), lambda x: len(regexp_replace(x, '[^0-9]', '', 'g')) between 9 and 15))::bigint n_phone
from t left join card on t.doc_id = card.doc_id
"""

QUALITY_COUNTS_SQL = rf"""
with d as (select doc_id, {_TEXT} t, {_WORDS.format(text=_TEXT)} ws from documents),
k as (select doc_id, i, array_to_string(ws[i:i + 4], ' ') k from (select doc_id, ws, unnest(range(1, len(ws) - 3)) i from d where len(ws) >= 5)),
r as (select doc_id, i from (select doc_id, i, count(*) over (partition by doc_id, k) n from k) where n > 1),
c as (select doc_id, count(distinct j) n from (select doc_id, unnest(range(i, i + 5)) j from r) group by doc_id),
l as (select doc_id, list_filter(string_split(t, chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) ls from d)
select d.doc_id, len(ws)::bigint n_words, coalesce(list_sum(list_transform(ws, lambda w: length(w))), 0)::bigint word_chars,
  length(regexp_replace(t, '[^#*$%&|<>]', '', 'g'))::bigint n_symbols, (len(ls) - len(list_distinct(ls)))::bigint n_dup_lines,
  coalesce(c.n, 0)::bigint n_repeat_words, len(ws) < 10 or 100 * coalesce(c.n, 0) > 20 * len(ws) base_failed
from d join l using (doc_id) left join c using (doc_id)
"""


def oracles() -> dict:
    return {
        "op4_near_duplicates": NEAR_DUPLICATES_SQL,
        "op7_substring_dedup": SUBSTRING_DEDUP_SQL,
        "contract_pii_counts": PII_COUNTS_SQL,
        "contract_media_sizes": f"select doc_id, {_BYTES}::bigint n_bytes, (greatest(1, ceil({_BYTES} / 576.0)) * 576)::bigint payload_bytes from documents",
        "contract_quality_counts": QUALITY_COUNTS_SQL,
        "contract_decoded_texts": f"select doc_id, sha256({_TEXT}) decoded_sha256 from documents",
        "contract_packed_lengths": f"select doc_id, ({_BYTES} + 1)::bigint n_tokens from documents",
        "contract_model_tokens": f"select doc_id, (len({_WORDS.format(text=_TEXT)}) + 1)::bigint n_tokens from documents",
        "contract_counted_bytes": f"select doc_id, {_BYTES}::bigint n_bytes from documents",
    }
