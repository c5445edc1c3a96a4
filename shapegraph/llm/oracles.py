"""DuckDB SQL for the queries that SQL can express."""

from __future__ import annotations

from .secret_scan import KINDS, SPREAD, WIDELY
from .url_filter import LISTED, RULES


def _url_filters() -> str:
    """Rules by longest fit; the cascade is exact over the table's hosts, so its twin is plain list membership."""
    ordered = sorted(RULES, key=lambda r: -len(r[0] + r[1]))
    fits = lambda h, p: f"(host = '{h}' or ends_with(host, '.{h}')) and starts_with(path, '{p}')"
    rule = " ".join(f"when {fits(h, p)} then '{h}{p}'" for h, p, _ in ordered)
    verdict = " ".join(f"when {fits(h, p)} then '{v}'" for h, p, v in ordered)
    listed = " or ".join(f"host = '{d}' or ends_with(host, '.{d}')" for d in LISTED)
    return f"""with parts as (
    select page_id,
        translate(regexp_extract(coalesce(url, ''), '^(?s:.*?)://([^/?#]*)', 1), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz') as host,
        regexp_extract(coalesce(url, ''), '^(?s:.*?)://[^/?#]*([^?#]*)', 1) as path
    from pages)
select page_id, host, path, case {rule} else null end as rule, case {verdict} when {listed} then 'block' else 'allow' end as verdict, ({listed}) as listed from parts"""


def _secret_scans() -> str:
    """Pieces and matches alternate, so a match begins after the pieces and matches before it."""
    quote = lambda s: s.replace("'", "''")
    scans, spans = [], []
    for rank, k in enumerate(KINDS):
        p = quote(k.pattern)
        needs = "".join(f" and regexp_matches(v{rank}[i], '{quote(x)}')" for x in k.needs)
        scans.append(f"regexp_extract_all(body, '{p}', 0) as m{rank}, regexp_extract_all(body, '{p}', {k.group}) as v{rank}, string_split_regex(body, '{p}') as p{rank}")
        spans.append(f"select n, {rank} as rank, '{k.name}' as kind, {k.base} as base, length(v{rank}[i]) >= {k.least}{needs} as good, m{rank}[i] as m, v{rank}[i] as value, coalesce(list_sum(list_transform(p{rank}[1:i], lambda x: length(x))), 0) + coalesce(list_sum(list_transform(m{rank}[1:i - 1], lambda x: length(x))), 0) as begins from scanned, unnest(range(1, len(m{rank}) + 1)) as u(i)")
    union = " union all ".join(spans)
    n = lambda kind: f"count(*) filter (where kind = '{kind}') as n_{kind}"
    text = "kind || ':' || cast(begins as bigint) || ':' || cast(begins + length(m) as bigint)"
    return f"""with numbered as materialized (select row_number() over () as n, doc_id, source, lang, coalesce(text, '') as body from documents),
scanned as materialized (select n, {", ".join(scans)} from numbered),
spans as materialized (select * from ({union}) as every_span where good),
owners as (select value, count(distinct coalesce('=' || source, '-')) >= {WIDELY} or count(distinct coalesce('=' || source, '-') || chr(10) || coalesce('=' || lang, '-')) >= {SPREAD} as copied from spans join numbered using (n) group by value),
judged as (select s.*, copied from spans s join owners using (value)),
found as (select n, {n("assign")}, {n("access")}, {n("hex")},
    string_agg({text}, ',' order by begins, rank) filter (where base) as base_list,
    string_agg({text}, ',' order by begins, rank) filter (where base or not copied) as all_list,
    string_agg({text}, ',' order by begins, rank) filter (where not copied) as live_list,
    count(*) filter (where not copied) as n_live, count(*) filter (where copied) as n_copied from judged group by n)
select doc_id, coalesce(n_assign, 0) as n_assign, coalesce(n_access, 0) as n_access, coalesce(n_hex, 0) as n_hex, sha256(coalesce(base_list, '')) as base_sha256, coalesce(all_list, '') as spans, coalesce(n_live, 0) as n_live, coalesce(n_copied, 0) as n_copied, coalesce(live_list, '') as live_spans
from numbered left join found using (n)"""


SQL: dict[str, str] = {"op5_secret_scans": _secret_scans(), "op9_url_filters": _url_filters()}
