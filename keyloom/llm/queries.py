"""Registered queries of the corpus operators and their oracle SQL."""

from __future__ import annotations

from collections.abc import Callable

from pyspark.sql import DataFrame, SparkSession

from .backoff_automaton import op10_backoff_automaton
from .decontamination import op9_decontamination
from .importance_sampling import op3_importance_sampling
from .language_id import op4_language_id
from .lexicon_bpe import op6_lexicon_bpe
from .media_columns import op2_media_columns
from .private_spans import op8_private_spans
from .repeated_bytes import op7_repeated_bytes
from .shingle_join import op1_shingle_join
from .token_store import op5_token_store

QUERIES: dict[str, Callable[[SparkSession, str], DataFrame]] = {
    "op1_shingle_join": op1_shingle_join,
    "op2_media_columns": op2_media_columns,
    "op3_importance_sampling": op3_importance_sampling,
    "op4_language_id": op4_language_id,
    "op5_token_store": op5_token_store,
    "op6_lexicon_bpe": op6_lexicon_bpe,
    "op7_repeated_bytes": op7_repeated_bytes,
    "op8_private_spans": op8_private_spans,
    "op9_decontamination": op9_decontamination,
    "op10_backoff_automaton": op10_backoff_automaton,
}

ORACLES: dict[str, str] = {
    "op1_shingle_join": r"""
with recursive words as (
    select doc_id, list_filter(string_split_regex(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[\x20\x09-\x0D]+'), lambda x: x <> '') as w from documents
), shingles as (
    select doc_id, unnest(list_distinct(case when len(w) >= 4 then list_transform(range(1, len(w) - 2), lambda i: array_to_string(w[i : i + 3], ' ')) when len(w) > 0 then [array_to_string(w, ' ')] else [] end)) as s from words
), sizes as (
    select doc_id, count(*) as n from shingles group by doc_id
), shared as (
    select a.doc_id as u, b.doc_id as v, count(*) as c from shingles a join shingles b on a.s = b.s and a.doc_id < b.doc_id group by all
), links as (
    select u, v from shared join sizes x on x.doc_id = u join sizes y on y.doc_id = v where 100 * c >= 85 * (x.n + y.n - c)
), edges as (
    select u, v from links union all select v, u from links
), degrees as (
    select u as doc_id, count(*) as n from edges group by u
), reached as (
    select doc_id, doc_id as other from documents union select r.doc_id, b.v from reached r join edges b on r.other = b.u
)
select d.doc_id, coalesce(s.n, 0) as n_shingles, c.component_id, coalesce(g.n, 0) as n_links from documents d left join sizes s using (doc_id) left join degrees g using (doc_id) join (select doc_id, min(other) as component_id from reached group by doc_id) c using (doc_id)
""",
}
