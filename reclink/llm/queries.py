"""The queries of this subpackage and, where SQL can express them, their SQL."""

from __future__ import annotations

from . import ann, embdup, langid, licenses, neardup, packing, quality, sampling, secrets, tokencount

QUERIES = {
    "op1_licenses": licenses.op1_licenses,
    "op2_langid": langid.op2_langid,
    "op3_sampled_pieces": sampling.op3_sampled_pieces,
    "op4_secrets": secrets.op4_secrets,
    "op5_ann": ann.op5_ann,
    "op6_token_counts": tokencount.op6_token_counts,
    "op7_pack": packing.op7_pack,
    "op8_quality": quality.op8_quality,
    "op9_neardup": neardup.op9_neardup,
    "op10_embedding_neardup": embdup.op10_embedding_neardup,
}

#: Components of links e(a, b) over all nodes: the smallest one that each reaches.
_REACH = "reach as (select a as node, b as other from e union select b, a from e union select r.node, t.b from reach r join (select a, b from e union select b, a from e) t on t.a = r.other)"

_SHINGLES = r"""words as materialized (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') as w from documents),
 sets as materialized (select doc_id, case when length(w) = 0 then [] when length(w) = 1 then w else list_distinct(list_transform(range(1, length(w)), lambda i: w[i] || ' ' || w[i + 1])) end as s from words)"""

_UNIT = """given as materialized (select vec_id, cast(embedding as double[]) as x from embeddings where embedding is not null and length(list_filter(embedding, lambda c: c is null or not isfinite(c))) = 0 and length(list_filter(embedding, lambda c: c <> 0)) > 0)"""

#: What SQL can say whole.  The other operators' results hold a trained model's scores, ids of a tokenizer, sampled or
#: approximate answers, or matches by patterns that look around, which the checking engine's patterns cannot; tests hold
#: them against brute force.
ORACLES: dict[str, str] = {
    "op9_neardup": f"""with recursive {_SHINGLES},
 e as materialized (select x.doc_id as a, y.doc_id as b from sets x join sets y on x.doc_id < y.doc_id and length(x.s) > 0 and 100 * length(x.s) >= 80 * length(y.s) and 100 * length(y.s) >= 80 * length(x.s)
  where 100 * length(list_intersect(x.s, y.s)) >= 80 * (length(x.s) + length(y.s) - length(list_intersect(x.s, y.s)))), {_REACH}
 select doc_id, cast(length(s) as bigint) as n_shingles, least(doc_id, coalesce(low, doc_id)) as component_id, doc_id = least(doc_id, coalesce(low, doc_id)) as kept from sets left join (select node, min(other) as low from reach group by node) on node = doc_id""",
    "op10_embedding_neardup": f"""with recursive {_UNIT},
 e as materialized (select x.vec_id as a, y.vec_id as b from given x join given y on x.vec_id < y.vec_id and length(x.x) = length(y.x) where list_cosine_similarity(x.x, y.x) >= 0.95), {_REACH}
 select vec_id, coalesce(n, 0) as n_links, least(vec_id, coalesce(low, vec_id)) as component_id, vec_id = least(vec_id, coalesce(low, vec_id)) as kept from embeddings left join (select node, min(other) as low from reach group by node) on node = vec_id
 left join (select a, count(*) as n from (select a, b from e union all select b, a from e) group by a) on a = vec_id""",
}
