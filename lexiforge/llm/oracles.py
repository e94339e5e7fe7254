"""DuckDB SQL of the queries that SQL can express.

The others are tested against brute-force versions: token counts, fingerprints, mixing, toxicity, packing.
"""

from __future__ import annotations

from . import quality, secrets

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"

WARC = """
    with p as (select page_id, coalesce(encode(html), ''::blob) as b from pages),
    q as (select page_id, octet_length(b) as n, sha256(b) as d from p),
    r as (select *, case when n >= 100 then min(page_id) over (partition by d, n >= 100) end as f from q)
    select page_id, n::bigint as payload_bytes, d as payload_digest,
      case when f is null or f = page_id then 'response' else 'revisit' end as record_type,
      case when f <> page_id then f end as refers_to from r"""

EXACT = r"""
    with d as (select doc_id, length(coalesce(text, '')) as n,
      sha256(regexp_replace(coalesce(text, ''), '[\x20\x09-\x0D]', '', 'g')) as h from documents)
    select doc_id, first_value(doc_id) over w as keep_id, count(*) over (partition by h)::bigint as group_size,
      doc_id = first_value(doc_id) over w as kept, h as text_sha256
    from d window w as (partition by h order by n desc, doc_id)"""

SUFFIX = """
    with d as materialized (select doc_id, hex(coalesce(text, '')) as h from documents),
    w as (select doc_id, unnest(range(0, length(h) // 2 - 99)) as s, unnest(list_transform(range(0, length(h) // 2 - 99), lambda i: md5_number(substring(h, 2 * i + 1, 200)))) as k from d where length(h) >= 200),
    f as (select doc_id, s, row_number() over (partition by k order by doc_id, s) as nth from w),
    l as (select doc_id, s, case when s <= lag(s) over (partition by doc_id order by s) + 100 then 0 else 1 end as fresh from f where nth > 1),
    g as (select doc_id, s, sum(fresh) over (partition by doc_id order by s) as g from l),
    r as materialized (select doc_id, min(s) as a, max(s) + 100 as b from g group by doc_id, g),
    k as (select doc_id, a, coalesce(lag(b) over (partition by doc_id order by a), 0) as z from (select doc_id, a, b from r union all select doc_id, length(h) // 2, null from d)),
    t as (select k.doc_id, string_agg(substring(h, 2 * z + 1, 2 * (a - z)), '' order by a) as kept from k join d using (doc_id) group by k.doc_id),
    n as (select doc_id, sum(b - a) as removed, count(*) as spans from r group by doc_id)
    select d.doc_id, (length(h) // 2)::bigint as n_bytes, coalesce(removed, 0)::bigint as n_removed, coalesce(spans, 0)::bigint as n_spans, sha256(unhex(kept)) as kept_sha256
    from d join t using (doc_id) left join n using (doc_id)"""


def quality_sql(rules=quality.RULES) -> str:
    measure = {
        "mean_word_chars": "word_chars / greatest(n_words, 1)",
        "symbol_ratio": "n_symbols / greatest(n_words, 1)",
        "stop_ratio": "n_stop / greatest(n_words, 1)",
        "dup_line_ratio": "n_dup_lines / greatest(n_lines, 1)",
    }
    fails = [f"(n_words >= {r.least_words} and ({' or '.join([f'{measure[r.measure]} < {r.lowest}'] * (r.lowest is not None) + [f'{measure[r.measure]} > {r.highest}'] * (r.highest is not None))}))" for r in rules]
    stop = ", ".join(f"'{w}'" for w in dict.fromkeys(quality.STOP_WORDS))
    return rf"""
    with d as materialized (select doc_id, coalesce(text, '') as t, {WORDS} as w,
        list_filter(string_split(coalesce(text, ''), chr(10)), lambda x: regexp_matches(x, '[^\x20\x09-\x0D]')) as lines from documents),
    g as (select doc_id, i, count(*) over (partition by doc_id, k) as c from (select doc_id, unnest(range(1, len(w) - 3)) as i, unnest(list_transform(range(1, len(w) - 3), lambda j: array_to_string(w[j:j + 4], ' '))) as k from d where len(w) >= 5)),
    r as (select doc_id, count(distinct p) as n from (select doc_id, unnest(range(i, i + 5)) as p from g where c > 1) group by doc_id),
    m as (select d.doc_id, len(w) as n_words, length(regexp_replace(t, '[\x20\x09-\x0D]', '', 'g')) as word_chars,
        length(t) - length(regexp_replace(t, '[#*$%&|<>]', '', 'g')) as n_symbols, len(lines) as n_lines,
        len(lines) - len(list_distinct(lines)) as n_dup_lines, coalesce(r.n, 0) as n_repeat_words,
        len(list_filter(w, lambda x: lower(x) in ({stop}))) as n_stop from d left join r using (doc_id)),
    b as (select *, n_words < 10 or 100 * n_repeat_words > 20 * n_words as base_failed from m)
    select doc_id, n_words::bigint as n_words, word_chars::bigint as word_chars, n_symbols::bigint as n_symbols, n_dup_lines::bigint as n_dup_lines,
      n_repeat_words::bigint as n_repeat_words, base_failed, not (base_failed or {" or ".join(fails)}) as kept from b"""


def secrets_sql() -> str:
    quoted = lambda p: "'" + p.replace("'", "''") + "'"

    def spans(kind: str, pattern: str, group: int = 0) -> str:
        p = quoted(pattern)
        return f"""select doc_id, {secrets.KINDS.index(kind)} as nth, '{kind}' as kind, part[i] as part,
          (list_sum(list_transform(gaps[1:i], lambda x: length(x))) + coalesce(list_sum(list_transform(found[1:i - 1], lambda x: length(x))), 0))::bigint as a, length(found[i]) as n
          from (select doc_id, gaps, found, part, unnest(range(1, len(found) + 1)) as i from (select doc_id, string_split_regex(t, {p}) as gaps, regexp_extract_all(t, {p}) as found, regexp_extract_all(t, {p}, {group}) as part from d where regexp_matches(t, {p})))"""

    table = "[" + ", ".join(str(secrets.millionths(c)) for c in range(secrets.WINDOW + 1)) + "]"
    w, last = secrets.WINDOW, secrets.CLASSES[-1]
    kind = "case " + " ".join(f"when regexp_matches(part, {quoted(c.pattern)}) then {secrets.KINDS.index(c.kind)}" for c in secrets.CLASSES[:-1]) + f" else {secrets.KINDS.index(last.kind)} end"
    most = "case nth " + " ".join(f"when {secrets.KINDS.index(c.kind)} then {secrets.most_concentration(c.least_bits)}" for c in secrets.CLASSES) + " end"
    names = "[" + ", ".join(f"'{k}'" for k in secrets.KINDS) + "]"
    written = lambda where: f"coalesce(string_agg(kind || ':' || a || ':' || b, ',' order by a, nth) filter ({where}), '')"
    return f"""
    with d as materialized (select doc_id, coalesce(text, '') as t from documents),
    base as (select doc_id, nth, kind, a, a + n as b from ({spans("assign", secrets.ASSIGN, 2)} union all {spans("access", secrets.ACCESS)} union all {spans("hex", secrets.HEX)}) where kind <> 'assign' or length(part) >= {secrets.LEAST_SECRET}),
    runs as ({spans(secrets.KINDS[3], secrets.CANDIDATE)}),
    cut as (select doc_id, a, string_split_regex(part, {quoted(secrets.ALLOWED)}) as gaps, regexp_extract_all(part, {quoted(secrets.ALLOWED)}) as found from runs),
    pieces as (select doc_id, a + coalesce(list_sum(list_transform(gaps[1:i - 1], lambda x: length(x))), 0)::bigint + coalesce(list_sum(list_transform(found[1:i - 1], lambda x: length(x))), 0)::bigint as a, gaps[i] as part from (select *, unnest(range(1, len(gaps) + 1)) as i from cut)),
    cand as (select doc_id, {kind} as nth, a, part, row_number() over () as id from pieces where length(part) >= {w} and regexp_matches(part, '[0-9]') and regexp_matches(part, '[A-Za-z]')),
    win as (select id, doc_id, nth, a, unnest(range(0, length(part) - {w - 1})) as s, part from cand),
    chars as (select id, s, c, count(*) as n from (select id, s, unnest(string_split(substring(part, s + 1, {w}), '')) as c from win) group by all),
    conc as (select id, s, sum({table}[n + 1]) as conc from chars group by all),
    hit as (select any_value(doc_id) as doc_id, any_value(nth) as nth, any_value(a) as a, min(s) as lo, max(s) as hi from win join conc using (id, s) where conc <= {most} group by id),
    every as (select * from base union all select doc_id, nth, {names}[nth + 1], a + lo, a + hi + {w} from hit)
    select d.doc_id, count(*) filter (kind = 'assign')::bigint as n_assign, count(*) filter (kind = 'access')::bigint as n_access, count(*) filter (kind = 'hex')::bigint as n_hex,
      sha256({written("nth < 3")}) as base_sha256, {written("nth is not null")} as spans
    from d left join every using (doc_id) group by d.doc_id"""


ORACLES = {
    "op1_warc_bundles": WARC,
    "op2_exact_dedup": EXACT,
    "op5_secret_entropy": secrets_sql(),
    "op7_quality_rules": quality_sql(),
    "op9_suffix_dedup": SUFFIX,
}
