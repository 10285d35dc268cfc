"""SQL for the other engine that results are compared with: the views, rules and methods by plain relations and recursion."""

from __future__ import annotations


def norm(x: str) -> str:
    return f"trim(regexp_replace(lower({x}), '[^\\p{{L}}\\p{{N}}]+', ' ', 'g'))"


def _skeleton(x: str) -> str:
    return f"substr({x}, 1, 1) || translate(substr({x}, 2), 'aeiou', '')"


def catalog_pairs(hard: bool = False) -> str:
    messy = "case when p_partkey % 3 = 0 then replace(messy, ' brand ', ' ') else messy end" if hard else "messy"
    return f"""
parts0 as (select p_partkey, {norm("p_type")} as t, {norm("p_name")} as n, {norm("p_brand")} as b from part),
parts1 as (select *, split_part(n, ' ', 1) as n1, split_part(n, ' ', 2) as n2, t || ' ' || n || ' ' || b as clean from parts0),
parts2 as (select *, case p_partkey % 4 when 0 then substr(t, 1, 3) || ' ' || n || ' ' || b
    when 1 then t || ' ' || {_skeleton("n1")} || ' ' || {_skeleton("n2")} || ' ' || b
    when 2 then t || ' ' || substr(n1, 1, 1) || substr(n2, 1, 1) || ' ' || b else clean end as messy from parts1),
twins as (select distinct clean, {messy} as messy from parts2)"""


def strings(source: str, column: str = "s", max_tokens: int | None = None, name: str = "strs") -> str:
    cap = f" where len(toks) <= {max_tokens}" if max_tokens else ""
    return f"""
{name}0 as (select distinct {norm(column)} as norm from {source}),
{name}1 as (select norm, string_split(norm, ' ') as toks from {name}0 where norm <> ''),
{name} as (select norm, toks, list_distinct(toks) as uniq, len(toks) as n_tok, len(list_distinct(toks)) as n_uniq from {name}1{cap})"""


def catalog(hard: bool = False) -> str:
    return catalog_pairs(hard) + ",\nboth_forms as (select clean as s from twins union select messy from twins)," + strings("both_forms")


PLANTED = f"""
planted0 as (select substr(t, 1, 3) as abbr, t as "full" from parts1 union select {_skeleton("n1")}, n1 from parts1 union select {_skeleton("n2")}, n2 from parts1
    union select substr(n1, 1, 1) || substr(n2, 1, 1), n from parts1),
rules as (select distinct abbr, "full" from planted0 where abbr <> "full" and abbr <> '' and "full" <> '')"""

TITLES = "titles0 as (select regexp_replace(regexp_extract(html, '<title>([^<]*)</title>', 1), '&[a-zA-Z0-9#]+;', ' ', 'g') as s from pages)," + strings("titles0")
SENTENCES = "sent0 as (select unnest(regexp_split_to_array(text, '[.\\n]')) as s from documents where lang = 'en')," + strings("sent0", max_tokens=10)
TURNS = "turn0 as (select unnest(regexp_split_to_array(text, '[.\\n]')) as s from conversations)," + strings("turn0", max_tokens=10)
LINES = "line0 as (select unnest(string_split(text, chr(10))) as s from documents where lang = 'en')," + strings("line0", max_tokens=10)
LABELS = f"""
labels0 as (select {norm("r_name")} as s from region union select {norm("n_name")} from nation union select {norm("c_mktsegment")} from customer
    union select {norm("o_orderpriority")} from orders union select {norm("event_type")} from events union select {norm("p_type")} from part),"""
CODES = LABELS + f"""
labels1 as (select s from labels0 union select substr(s, 1, 4) from labels0),{strings("labels1")}"""
CLIPPED = LABELS + f"""
labels1 as (select s from labels0 union select array_to_string(list_transform(string_split(s, ' '), lambda w: substr(w, 1, 3)), ' ') from labels0),{strings("labels1")}"""
CLIP_RULES = "rules as (select distinct substr(w, 1, 3) as abbr, w as \"full\" from (select unnest(string_split(s, ' ')) as w from labels0) where length(w) > 3)"

CODE_RULES = "rules as (select distinct trim(substr(s, 1, 4)) as abbr, s as \"full\" from labels0 where s <> '' and trim(substr(s, 1, 4)) not in ('', s))"


def inline_rules(pairs: list[tuple[str, str]]) -> str:
    return "rules as (select * from (values " + ", ".join(f"('{a}', '{b}')" for a, b in sorted(set(pairs))) + ') as v(abbr, "full"))'


def inline_strings(values: list[str]) -> str:
    return "given as (select * from (values " + ", ".join(f"('{v}')" for v in values) + ") as v(s))," + strings("given")


#: Sides that apply, spans, and places where a side stands.
OCCURRENCES = """
sides as (select abbr as app, "full" as rw from rules union all select "full", abbr from rules),
span0 as (select norm, toks, n_tok, unnest(range(1, n_tok + 1)) as s from strs),
span1 as (select norm, toks, s, unnest(range(s, n_tok + 1)) as e from span0),
spans as (select norm, s, e, array_to_string(toks[s:e], ' ') as span from span1),
occ as (select norm, s, e, string_split(rw, ' ') as rw from spans join sides on span = app)"""

DERIVED = """
rec as (select norm, toks, n_tok, 1::bigint as pos, []::varchar[] as made from strs
    union select * from (
        select r.norm, r.toks, r.n_tok, r.pos + 1, list_append(r.made, r.toks[r.pos]) from rec r where r.pos <= r.n_tok
        union all select r.norm, r.toks, r.n_tok, o.e + 1, list_concat(r.made, o.rw) from rec r join occ o on o.norm = r.norm and o.s = r.pos)),
derived as (select distinct norm, made from rec where pos = n_tok + 1)"""


def osd_join(num: int, den: int, order_filter: str = "") -> str:
    """s1 < s2 and the better direction's ratio of derived and plain token sets."""
    return f"""
dset as (select distinct norm, list_sort(list_distinct(made)) as d from derived),
dids as (select d, row_number() over () as did from (select distinct d from dset)),
dtok as (select did, len(d) as n, unnest(d) as tok from dids),
stok as (select norm, n_uniq, unnest(uniq) as tok from strs),
met as (select did, n, norm as plain, n_uniq, count(*) as i from dtok join stok using (tok) group by all),
good as (select did, plain, i, n + n_uniq - i as u from met where {den} * i >= {num} * (n + n_uniq - i)),
ways as (select dset.norm as a, plain as b, i, u from good join dids using (did) join dset using (d) where dset.norm <> plain),
matched as (select least(a, b) as s1, greatest(a, b) as s2, max(i / u) as best from ways group by all)"""


def with_(*parts: str, recursive: bool = True) -> str:
    return "with " + ("recursive " if recursive else "") + ",\n".join(p.strip().rstrip(",") for p in parts) + "\n"


#: Prefix signatures by df, ties by token; {n} and {d} the threshold.
def prefixes(num: int, den: int) -> str:
    return f"""
voc as (select tok, count(*) as df from (select unnest(uniq) as tok from strs) group by tok),
ranked as (select norm, n_uniq, tok, row_number() over (partition by norm order by df, tok) as rn from (select norm, n_uniq, unnest(uniq) as tok from strs) join voc using (tok)),
pf as (select norm, tok from ranked where rn <= (({den} - {num}) * n_uniq) // {den} + 1)"""


def jaccard_pairs(num: int, den: int) -> str:
    return f"""
jt as (select norm, n_uniq, unnest(uniq) as tok from strs),
jm as (select a.norm as s1, b.norm as s2, count(*) as inter, any_value(a.n_uniq + b.n_uniq) as total from jt a join jt b using (tok) where a.norm < b.norm group by all),
jac as (select s1, s2, inter, total - inter as uni from jm where {den} * inter >= {num} * (total - inter))"""


def filtered_pairs(num: int, den: int) -> str:
    """jac as in jaccard_pairs, but only of strings that share a token of their prefixes (after prefixes())."""
    return f"""
near as (select distinct a.norm as s1, b.norm as s2 from pf a join pf b using (tok) where a.norm < b.norm),
nm as (select s1, s2, len(list_intersect(x.uniq, y.uniq)) as inter, x.n_uniq + y.n_uniq as total from near join strs x on x.norm = s1 join strs y on y.norm = s2),
jac as (select s1, s2, inter, total - inter as uni from nm where {den} * inter >= {num} * (total - inter))"""


#: Rules from the parts that matched strings (jac) do not share, in the order in which they stand; needs two pairs or more.
FROM_EXAMPLES = """
apart as (select list_filter(x.toks, lambda t, i: not list_contains(y.toks, t) and list_position(x.toks, t) = i) as p, list_filter(y.toks, lambda t, i: not list_contains(x.toks, t) and list_position(y.toks, t) = i) as q
    from jac join strs x on x.norm = s1 join strs y on y.norm = s2),
short as (select p, q, array_to_string(p, ' ') as pt, array_to_string(q, ' ') as qt from apart where len(p) between 1 and 4 and len(q) between 1 and 4),
turned as (select case when len(p) > len(q) or (len(p) = len(q) and pt > qt) then [qt, pt] else [pt, qt] end as r from short),
exemplified as (select r[1] as abbr, r[2] as "full", count(*) as support from turned group by all having count(*) >= 2)"""


def vowel_test(abbr: str = "abbr", full: str = '"full"') -> str:
    return f"""regexp_matches({full}, '^' || regexp_replace(regexp_replace({abbr}, '([^aeiou])', '.*\\1', 'g'), '([aeiou])', '(?:|.*[^b-df-hj-np-tv-z])\\1', 'g'))"""


def learned(max_full: int, delta: int = 0, min_chars: int = 1) -> str:
    """Candidate rules over strs: tokens or their one-letter-short forms as LIKE patterns."""
    words = f"words as (select distinct unnest(uniq) as abbr from strs), vocab as (select abbr from words where length(abbr) >= {min_chars})"
    if delta:
        short = "forms as (select abbr, abbr as v from vocab union select abbr, substr(abbr, 1, i - 1) || substr(abbr, i + 1) from (select abbr, unnest(range(1, length(abbr) + 1)) as i from vocab))"
    else:
        short = "forms as (select abbr, abbr as v from vocab)"
    return f"""{words}, {short}, patterns as (select abbr, regexp_replace(v, '(.)', '%\\1', 'g') || '%' as p from forms where v <> ''),
ls0 as (select norm, toks, n_tok, unnest(range(1, n_tok + 1)) as s from strs),
ls1 as (select toks, s, unnest(range(s, least(n_tok, s + {max_full - 1}) + 1)) as e from ls0),
fulls as (select distinct array_to_string(toks[s:e], ' ') as "full" from ls1),
learnt as (select distinct abbr, "full" from patterns join fulls on replace("full", ' ', '') like p where abbr <> "full")"""
