"""Oracle SQL for DuckDB where SQL can express an operator."""

from __future__ import annotations

from tilecomp.llm.repetition import BASE_PERCENT, BASE_WINDOW, LINE_LIMIT, MIN_WORDS, NGRAM_LIMITS

WORDS = r"regexp_extract_all(coalesce(text, ''), '[^\x20\x09-\x0D]+')"
SPLIT = f"d as (select doc_id, coalesce(text, '') as text, {WORDS} w from documents), words as (select doc_id, unnest(w) word, generate_subscripts(w, 1) p from d)"


def _ngram(n: int) -> str:
    """Characters and number of the words under n-grams that a text repeats."""
    frame = f"(partition by doc_id order by p rows between current row and {n - 1} following)"
    return (
        f"g{n} as (select doc_id, p, word, string_agg(word, ' ') over {frame} s, count(*) over {frame} c from words), "
        f"f{n} as (select doc_id, p, word, case when c = {n} and count(*) over (partition by doc_id, s, c) > 1 then 1 else 0 end hit from g{n}), "
        f"h{n} as (select doc_id, word, max(hit) over (partition by doc_id order by p rows between {n - 1} preceding and current row) gone from f{n}), "
        f"r{n} as (select doc_id, cast(sum(gone) as bigint) k, cast(sum(gone * length(word)) as bigint) chars from h{n} group by doc_id)"
    )


OP1 = (
    f"with {SPLIT}, "
    + ", ".join(_ngram(n) for n in sorted({*NGRAM_LIMITS, BASE_WINDOW}))
    + r""", lines as (select doc_id, unnest(string_split(text, chr(10))) line, generate_subscripts(string_split(text, chr(10)), 1) p from d),
    full_lines as (select doc_id, line, row_number() over (partition by doc_id, line order by p) r, list_sum(list_transform(regexp_extract_all(line, '[^\x20\x09-\x0D]+'), lambda x: length(x))) chars from lines where regexp_matches(line, '[^\x20\x09-\x0D]')),
    dup as (select doc_id, cast(count(*) filter (r > 1) as bigint) n, cast(coalesce(sum(chars) filter (r > 1), 0) as bigint) chars from full_lines group by doc_id),
    m as (select d.doc_id, cast(len(w) as bigint) n_words, cast(coalesce(list_sum(list_transform(w, lambda x: length(x))), 0) as bigint) word_chars, cast(length(regexp_replace(text, '[^#*$%&|<>]', '', 'g')) as bigint) n_symbols,
      coalesce(dup.n, 0) n_dup_lines, coalesce(dup.chars, 0) dup_line_chars, """
    + f"coalesce(r{BASE_WINDOW}.k, 0) n_repeat_words, "
    + ", ".join(f"coalesce(r{n}.chars, 0) dup_{n}gram_chars" for n in NGRAM_LIMITS)
    + " from d left join dup using (doc_id) "
    + " ".join(f"left join r{n} using (doc_id)" for n in sorted({*NGRAM_LIMITS, BASE_WINDOW}))
    + f"), v as (select *, n_words < {MIN_WORDS} or 100 * n_repeat_words > {BASE_PERCENT} * n_words base_failed from m) "
    + f"select *, not base_failed and 100 * dup_line_chars <= {LINE_LIMIT} * word_chars"
    + "".join(f" and 100 * dup_{n}gram_chars <= {most} * word_chars" for n, most in NGRAM_LIMITS.items())
    + " kept from v"
)

OP2 = f"""with {SPLIT},
win as (select doc_id, p, string_agg(word, ' ') over f s, count(*) over f c from words window f as (partition by doc_id order by p rows between current row and 49 following)),
least as (select s, min(doc_id) m from win where c = 50 group by s),
hit as (select doc_id, p from win join least using (s) where c = 50 and m < doc_id),
mark as (select words.doc_id, words.p, word, max(case when hit.p is null then 0 else 1 end) over (partition by words.doc_id order by words.p rows between 49 preceding and current row) gone from words left join hit on words.doc_id = hit.doc_id and words.p = hit.p),
got as (select doc_id, count(*) n_words, cast(sum(gone) as bigint) n_removed, coalesce(string_agg(word, ' ' order by p) filter (gone = 0), '') kept from mark group by doc_id)
select d.doc_id, coalesce(n_words, 0) n_words, coalesce(n_removed, 0) n_removed, sha256(coalesce(kept, '')) kept_sha256 from d left join got using (doc_id)"""

OP3 = rf"""with recursive lowered as (select doc_id, regexp_extract_all(translate(coalesce(text, ''), 'ABCDEFGHIJKLMNOPQRSTUVWXYZ', 'abcdefghijklmnopqrstuvwxyz'), '[^\x20\x09-\x0D]+') w from documents),
words as (select doc_id, unnest(w) word, generate_subscripts(w, 1) p from lowered where len(w) >= 2),
sh as (select distinct doc_id, word || ' ' || lead(word) over (partition by doc_id order by p) s from words qualify lead(word) over (partition by doc_id order by p) is not null union all select doc_id, w[1] from lowered where len(w) = 1),
size as (select doc_id, count(*) n from sh group by doc_id),
met as (select a.doc_id x, b.doc_id y, count(*) k from sh a join sh b on a.s = b.s and a.doc_id < b.doc_id group by 1, 2),
link as (select x, y from met join size a on a.doc_id = x join size b on b.doc_id = y where 100 * k >= 80 * (a.n + b.n - k)),
ends as (select x, y from link union all select y, x from link),
reach(a, b) as (select doc_id, doc_id from documents union select r.a, e.y from reach r join ends e on r.b = e.x),
comp as (select a doc_id, min(b) component_id from reach group by a)
select d.doc_id, coalesce(n, 0) n_shingles, component_id, d.doc_id = component_id kept from documents d left join size using (doc_id) join comp using (doc_id)"""

OP5 = rf"""with sized as (select doc_id, source, cast(len({WORDS}) as bigint) size from documents),
src as (select source, cast(sum(size) as bigint) source_size from sized group by source),
ranked as (select *, cast(list_extract([5, 2, 1], cast((row_number() over (order by source nulls last) - 1) % 3 + 1 as int)) as double) weight, cast(source_size as double) z from src),
fill as (select *, 1.5 * sum(z) over () - 2 * coalesce(sum(z) over f, 0.0) rest, sum(weight) over () - coalesce(sum(weight) over f, 0.0) rest_weight from ranked window f as (order by z / weight, source nulls last rows between unbounded preceding and 1 preceding)),
capped as (select *, 2 * z * rest_weight <= weight * rest capped from fill),
t as (select source, source_size, case when capped then 2 * z else weight * (1.5 * sum(z) over () - 2 * sum(case when capped then z else 0.0 end) over ()) / sum(case when capped then 0.0 else weight end) over () end target, z from capped),
r as (select *, case when source_size > 0 then least(target / z, 2.0) else 0.0 end rate from t),
u as (select doc_id, source, size, k, cast(('0x' || substr(md5(coalesce(cast(doc_id as varchar), 'null') || ':' || cast(k // 4 as varchar)), cast(8 * (k % 4) + 1 as int), 8)) as bigint) / 4294967296.0 u from sized, (select unnest(range(16)) k) g),
miss as (select r.source, k, abs(cast(sum(case when u < rate - floor(rate) then size else 0 end) as double) - any_value(rate - floor(rate)) * any_value(source_size)) m from u join r on u.source is not distinct from r.source group by 1, 2),
seed as (select source, k from (select *, row_number() over (partition by source order by m, k) n from miss) z where n = 1)
select u.doc_id, u.size, r.source_size, r.target, cast(u.size * (floor(rate) + case when u.u < rate - floor(rate) then 1 else 0 end) as bigint) taken from u join r on u.source is not distinct from r.source join seed on seed.source is not distinct from u.source and seed.k = u.k"""

_FIVE = "cast('0x' || substr(h, {a}, 5) as bigint)"
_B32 = " || ".join(f"substr('ABCDEFGHIJKLMNOPQRSTUVWXYZ234567', cast(({_FIVE.format(a=5 * k + 1)} >> {s}) & 31 as int) + 1, 1)" for k in range(8) for s in (15, 10, 5, 0))
OP6 = f"""with p as (select page_id, coalesce(html, '') html, sha1(coalesce(html, '')) h from pages),
f as (select *, min(page_id) over (partition by h) least from p)
select page_id, cast(strlen(html) as bigint) payload_bytes, {_B32} payload_digest, case when page_id = least then 'response' else 'revisit' end record_type, case when page_id = least then null else least end refers_to from f"""
