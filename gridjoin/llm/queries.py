"""The registered queries of this subpackage and their SQL."""

from __future__ import annotations

from gridjoin.llm.decontamination import op8_decontamination
from gridjoin.llm.language_id import op2_language_id
from gridjoin.llm.line_dedup import op3_line_dedup
from gridjoin.llm.mixing import op6_mixing
from gridjoin.llm.near_dedup import op9_near_dedup
from gridjoin.llm.quality_model import op5_quality_model
from gridjoin.llm.quality_rules import op10_quality_rules
from gridjoin.llm.token_counts import op1_token_counts
from gridjoin.llm.token_files import op7_token_files
from gridjoin.llm.url_filters import op4_url_filters

QUERIES = {
    "op1_token_counts": op1_token_counts,
    "op2_language_id": op2_language_id,
    "op3_line_dedup": op3_line_dedup,
    "op4_url_filters": op4_url_filters,
    "op5_quality_model": op5_quality_model,
    "op6_mixing": op6_mixing,
    "op7_token_files": op7_token_files,
    "op8_decontamination": op8_decontamination,
    "op9_near_dedup": op9_near_dedup,
    "op10_quality_rules": op10_quality_rules,
}

WORD = r"[^\x20\x09-\x0D]+"
FOLDED = "translate(text, 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz')"

# The queue order is by md5, which both engines have; every sum is of whole numbers or halves, so the doubles agree.
MIXING = f"""
with d as (select doc_id, source, coalesce(len(regexp_extract_all(text, '{WORD}')), 0) size, md5('7:' || cast(doc_id as varchar)) k from documents),
s as (select source, sum(size) source_size, row_number() over (order by source nulls last) - 1 place from d group by source),
w as (select *, case when source_size > 0 then [5.0::double, 2.0, 1.0][place % 3 + 1] else 0 end weight, (3 * source_size)::double lim from s),
l as (select *, sum(lim) over by_level - lim full_, sum(weight) over () - sum(weight) over by_level + weight open_, (sum(source_size) over ())::double budget from w window by_level as (order by case when weight > 0 then lim / weight end nulls first, place)),
t as (select *, case when open_ > 0 then (budget - full_) / open_ end try_ from l),
v as (select *, first_value(case when try_ <= case when weight > 0 then lim / weight end then try_ end ignore nulls) over (order by case when weight > 0 then lim / weight end nulls first, place rows between unbounded preceding and unbounded following) level from t),
g as (select source, place, source_size, coalesce(least(lim, level * weight), 0) target from v),
q as (select d.*, g.place, g.source_size, g.target, sum(size) over (partition by g.place order by k, doc_id, size rows unbounded preceding) served from d join g on d.source is not distinct from g.source),
c as (select q.*, pass, (pass * source_size + served - size / 2) / target finish from q, (select unnest(range(3)) pass) where size > 0 and pass * source_size + served - size / 2 <= target),
p as (select *, sum(size) over (order by finish, place, served, pass rows unbounded preceding) - size / 2 pos from c),
n as (select doc_id, place, served, count(*) times from p where pos <= (select sum(size) from d) group by 1, 2, 3)
select q.doc_id, cast(q.size as bigint) size, cast(q.source_size as bigint) source_size, q.target, cast(q.size * coalesce(n.times, 0) as bigint) taken
from q left join n on q.doc_id = n.doc_id and q.place = n.place and q.served = n.served"""

# Brute force: every pair that shares a shingle is compared; the smallest id spreads over the links.
NEAR = f"""
with recursive w as (select doc_id, regexp_extract_all(coalesce({FOLDED}, ''), '{WORD}') w from documents),
s as (select distinct doc_id, case when len(w) < 5 then w else w[i:i + 4] end g from (select doc_id, w, unnest(range(1, greatest(len(w) - 4, 1) + 1)) i from w where len(w) > 0)),
n as (select doc_id, count(*) n from s group by 1),
i as (select a.doc_id a, b.doc_id b, count(*) c from s a join s b on a.g = b.g and a.doc_id < b.doc_id group by 1, 2),
e as (select a, b from i join n x on x.doc_id = a join n y on y.doc_id = b where 100 * c >= 85 * (x.n + y.n - c)),
both_ as (select a, b from e union all select b, a from e),
r as (select doc_id, doc_id root from w union select both_.b, r.root from r join both_ on both_.a = r.doc_id where r.root < both_.b),
m as (select doc_id, min(root) component_id from r group by 1)
select m.doc_id, coalesce(n.n, 0) n_shingles, m.component_id, m.doc_id = m.component_id kept from m left join n on m.doc_id = n.doc_id"""

# SQL for those whose results SQL can give; the others are tested by brute force.
ORACLES: dict[str, str] = {"op6_mixing": MIXING, "op9_near_dedup": NEAR}
