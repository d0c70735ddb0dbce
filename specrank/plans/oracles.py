"""DuckDB SQL of the queries, written apart from the engine: named blocks that are put together as needed.

No code of the engine is used here; constants are repeated on purpose, so that a change on one side shows.
"""

from __future__ import annotations

import re

TOK = r"'[\p{L}\p{N}]+'"
LAM, MIX, MU, SIGMA, K = 0.5, 0.5, 10.0, 1e-4, 20


def words_of(text: str) -> str:
    return f"unnest(regexp_extract_all(lower({text}), {TOK}))"


def h(text: str) -> str:
    return f"cast('0x' || substr(md5({text}), 1, 8) as bigint)"


def band(col: str, edges: list, names: list[str]) -> str:
    return "case " + " ".join(f"when {col} < {e} then '{n}'" for e, n in zip(edges, names)) + f" when {col} is not null then '{names[-1]}' end"


SIZE = ([11, 21, 31, 41], ["tiny", "compact", "regular", "wide", "giant"])
PRICE = ([920.0, 940.0, 960.0, 980.0], ["bargain", "low", "middle", "upper", "premium"])
LENGTH = ([500, 3000], ["short", "middle", "long"])
KIND, COLOUR = "split_part(p_name, ' ', 2)", "split_part(p_name, ' ', 1)"
B: dict[str, str] = {}

_lean = [("colour", COLOUR), ("kind", KIND), ("brand", "p_brand"), ("type", "p_type"), ("size", band("p_size", *SIZE)), ("price", band("p_retailprice", *PRICE))]
_rows = lambda src, key, cat, attrs: " union ".join(f"select {key}::bigint as entity_id, {cat} as category, '{a}' as attribute, ({v})::varchar as value from {src}" for a, v in attrs)
_keyed = lambda sql: f"select *, attribute || '=' || value as spec from ({sql}) where value is not null and trim(value) <> ''"
B["lean"] = _keyed(_rows("part", "p_partkey", KIND, _lean))
B["places"] = f"select distinct l_partkey, {KIND} as kind, n_name, r_name from lineitem join supplier on l_suppkey = s_suppkey join nation on s_nationkey = n_nationkey join region on n_regionkey = r_regionkey join part on p_partkey = l_partkey"
B["full"] = "select * from lean union all " + _keyed(_rows("places", "l_partkey", "kind", [("nation", "n_name"), ("region", "r_name")]))
B["docspecs"] = _keyed(_rows("(select d.*, quality, toxic from documents d left join labels using (doc_id))", "doc_id", "null", [("lang", "lang"), ("source", "source"), ("length", band("n_chars", *LENGTH)), ("quality", "quality"), ("toxic", "toxic")]))


def norm(sql: str, key: str, keep: str) -> str:
    return f"select {keep}, w / sum(w) over (partition by {key}) as p from ({sql})"


for s in ("lean", "full"):
    B[f"sw_{s}"] = f"select spec, word, count(*) as n from (select spec, {words_of(chr(34) + 'attribute' + chr(34) + ' || chr(32) || value')} as word from (select distinct spec, attribute, value from {s})) group by all"
    B[f"bag_{s}"] = f"select entity_id, word, sum(n)::double as n from (select distinct entity_id, spec from {s}) join sw_{s} using (spec) group by all"
    B[f"even_{s}"] = f"select entity_id, spec, 1.0::double / count(*) over (partition by entity_id) as p from (select distinct entity_id, spec from {s})"
    B[f"freq_{s}"] = f"select spec, count(distinct entity_id) as n_entities from {s} group by spec"
    B[f"rare_{s}"] = norm(f"select entity_id, spec, 1.0::double / n_entities as w from (select distinct entity_id, spec from {s}) join freq_{s} using (spec)", "entity_id", "entity_id, spec")
    B[f"spectext_{s}"] = norm(f"select spec, word, n::double as w from sw_{s}", "spec", "spec, word")

B["common"] = f"select word, row_number() over (order by n desc, word) - 1 as r from (select word, count(*) as n from (select {words_of('text')} as word from documents where lang = 'en') group by word) order by n desc, word limit 200"
_pick = "case when d < 4 then 'price' when d < 7 then 'size' when d < 9 then 'type' when d < 11 then 'colour' when d < 12 then 'kind' else 'brand' end"
_base = "entity_id::varchar || '_' || sent_no::varchar"
B["sent0"] = f"select entity_id, sent_no, {_pick} as attribute from (select p_partkey::bigint as entity_id, i::int as sent_no, {h('p_partkey::varchar || ' + repr('s') + ' || i::varchar')} % 13 as d from part, range(5) as r(i) where p_partkey % 10 < 3 and i < 2 + {h(repr('n') + ' || p_partkey::varchar')} % 4)"
B["slots"] = (
    f"select entity_id, sent_no, spec, j, {h(_base + ' || ' + repr('p') + ' || j::varchar')} % 10 < 4 as planted, {h(_base + ' || ' + repr('l') + ' || j::varchar')} % 4 as l, "
    f"{h(_base + ' || ' + repr('b') + ' || j::varchar')} % (select count(*) from common) as b, attribute from sent0 join lean using (entity_id, attribute), range(6) as r(j)"
)
B["sentences"] = (
    "select entity_id, sent_no, string_agg(case when planted then 'v' || substr(md5(spec || l::varchar), 1, 6) else word end, ' ' order by j) || case when sent_no % 3 = 0 then ' ' || any_value(attribute) else '' end as sentence, spec as true_spec "
    "from slots left join common on r = b group by entity_id, sent_no, spec"
)
B["bag_text"] = f"select entity_id, word, count(*)::double as n from (select entity_id, {words_of('sentence')} as word from sentences) group by all"
B["forms"] = (
    f"select p_partkey::bigint as entity_id, 0 as form, {COLOUR} as text, {KIND} as category from part union all select p_partkey, 1, {KIND} || ' ' || {band('p_size', *SIZE)}, {KIND} from part "
    f"union all select p_partkey, 2, p_brand || ' ' || {band('p_retailprice', *PRICE)}, {KIND} from part union all select p_partkey, 3, p_type || ' ' || {COLOUR}, {KIND} from part"
)
B["props"] = "select event_id, ts, user_id, event_type, try_cast(json_extract_string(props, '$.k') as bigint) as k from events"
B["clicktext"] = "select c.entity_id, c.form, text, clicks from (select k as entity_id, (user_id % 4)::int as form, count(*) as clicks from props where event_type = 'click' and k is not null group by all having count(*) >= 3) c join forms using (entity_id, form)"
B["bag_log"] = f"select entity_id, word, sum(clicks)::double as n from (select entity_id, clicks, {words_of('text')} as word from clicktext) group by all"
for name, bags in (("full", ["full"]), ("lean", ["lean"]), ("text", ["lean", "text"]), ("log", ["lean", "log"])):
    union = " union all ".join(f"select word, n from bag_{b}" for b in bags)
    B[f"bg_{name}"] = f"select word, sum(n) / (select sum(n) from ({union})) as p from ({union}) group by word"
    entity = " union all ".join(f"select entity_id, word, n from bag_{b}" for b in bags)
    B[f"doc_{name}"] = norm(f"select entity_id, word, sum(n) as w from ({entity}) group by all", "entity_id", "entity_id, word")

# targets
_last = f"regexp_extract_all(lower(value), {TOK})[-1]"
for name, text in (("full", _last), ("text", "'v' || substr(md5(spec || '0'), 1, 6)")):
    B[f"easy_{name}"] = f"select row_number() over (order by {h(repr('q') + ' || spec')}, spec) as query_id, {text} as aspect_text, attribute, value, spec from (select distinct attribute, value, spec from lean) order by {h(repr('q') + ' || spec')}, spec limit 20"
    _kh = h("k::varchar || 'h' || spec")
    B[f"hard_{name}"] = (
        f"select k + 20 as query_id, row_number() over (partition by k order by {_kh}, spec) as aspect_no, aspect_text, attribute, value, spec, k from "
        f"(select e.*, k, row_number() over (partition by k, attribute order by {_kh}, spec) as one from easy_{name} e, range(1, 21) as r(k)) where one = 1"
    )
    B[f"wanted_{name}"] = f"select query_id, false as hard, 1 as aspect_no, aspect_text, attribute, value, spec from easy_{name} union all select query_id, true, aspect_no, aspect_text, attribute, value, spec from hard_{name} where aspect_no <= 2 + k % 2"
_md = "md5(entity_id::varchar || '|' || form::varchar)"
B["log_queries"] = f"select row_number() over (order by {_md}) as query_id, * from forms order by {_md} limit 425"
B["wanted_log"] = (
    "select query_id, false as hard, aspect_no, value as aspect_text, attribute, value, spec, q.category from log_queries q join "
    "(values (0, 'colour', 0), (1, 'kind', 1), (1, 'size', 2), (2, 'brand', 3), (2, 'price', 4), (3, 'type', 5), (3, 'colour', 6)) f(form, attribute, aspect_no) using (form) join lean using (entity_id, attribute)"
)
for name in ("full", "text", "log"):
    B[f"q_{name}"] = f"select query_id, word, count(*) as qtf from (select query_id, {words_of('aspect_text')} as word from wanted_{name}) group by all"
    B[f"qa_{name}"] = f"select query_id, aspect_no, word, count(*) as qtf from (select query_id, aspect_no, {words_of('aspect_text')} as word from wanted_{name}) group by all"

# prior
B["sids"] = "select entity_id::varchar || '_' || sent_no::varchar as sid, sentence from sentences"
B["sids_log"] = "select entity_id::varchar || '_' || form::varchar as sid, text as sentence from clicktext"
for name, attrs in (("", "select distinct attribute from lean"), ("_log", "select distinct value as attribute from lean")):
    B[f"swords{name}"] = f"select distinct sid, word from (select sid, {words_of('sentence')} as word from sids{name})"
    B[f"names{name}"] = f"select attribute, word, 1.0::double / count(*) over (partition by attribute) as share from (select distinct attribute, {words_of('attribute')} as word from ({attrs}))"
    B[f"occ{name}"] = f"select sid, attribute, sum(share) as occ from swords{name} join names{name} using (word) group by all"
    B[f"npmi{name}"] = (
        f"select attribute, word, case when cwa >= n then 1.0 else least(greatest(ln(cwa * n / (cw * ca)) / -ln(cwa / n), -1.0), 1.0) end as i from "
        f"(select attribute, word, sum(occ) as cwa from occ{name} join swords{name} using (sid) group by all) join (select word, count(*)::double as cw from swords{name} group by word) using (word) "
        f"join (select attribute, sum(occ) as ca from occ{name} group by attribute) using (attribute), (select count(*)::double as n from sids{name})"
    )
B["prior_text"] = norm("select attribute, word, i as w from npmi where i > 0", "attribute", "attribute, word")
B["prior_v"] = norm("select attribute, word, i as w from npmi_log where i > 0", "attribute", "attribute, word")
B["prior_log"] = norm("select l.attribute, word, sum(p) as w from prior_v v join (select distinct attribute, value from lean) l on l.value = v.attribute group by all", "attribute", "attribute, word")

# pooled text and EM
for t in ("text", "log"):
    for wname, w in (("pooled", "1.0::double"), ("share", "1.0::double / count(*) over (partition by entity_id)")):
        B[f"{wname}_{t}"] = norm(f"select spec, word, sum(n * w) as w from (select entity_id, spec, {w} as w from (select distinct entity_id, spec from lean)) join bag_{t} using (entity_id) group by all", "spec", "spec, word")
    B[f"frame_{t}"] = f"select b.entity_id, b.word, b.n, g.p as bg, s.spec from bag_{t} b join bg_{t} g using (word) join (select distinct entity_id, spec from lean) s using (entity_id)"
    for kind in ("em", "map"):
        for i in range(4):
            r = f"r{i}_{kind}_{t}"
            if i == 0:
                B[r] = f"select *, n / count(*) over (partition by entity_id, word) as e from frame_{t}"
            else:
                prev = f"{i - 1}_{kind}_{t}"
                B[r] = (
                    f"select *, sv / mix as pair_post, {LAM} * bg / ({LAM} * bg + {1 - LAM} * mix) as bg_post, n * {1 - LAM} * sv / ({LAM} * bg + {1 - LAM} * mix) as e from "
                    f"(select f.*, s.p * v.p as sv, sum(s.p * v.p) over (partition by f.entity_id, f.word) as mix from frame_{t} f join voc{prev} v using (spec, word) join sel{prev} s using (entity_id, spec))"
                )
            B[f"sel{i}_{kind}_{t}"] = norm(f"select entity_id, spec, sum(e) as w from {r} group by all", "entity_id", "entity_id, spec")
            extra = "" if kind == "em" else f" union all select spec, word, {MU} * p from (select distinct spec from frame_{t}) join prior_{t} on attribute = split_part(spec, '=', 1)"
            B[f"voc{i}_{kind}_{t}"] = norm(f"select spec, word, sum(e) as w from (select spec, word, e from {r}{extra}) group by all", "spec", "spec, word")
        sel = f"sel3_{kind}_{t}"
        B[f"marg_{kind}_{t}"] = f"select spec, sum(p) / (select count(distinct entity_id) from {sel}) as p from {sel} group by spec"
        B[f"back_{kind}_{t}"] = norm(f"select l.entity_id, l.spec, m.p as w from (select distinct entity_id, spec from lean) l join marg_{kind}_{t} m using (spec) where l.entity_id not in (select entity_id from {sel})", "entity_id", "entity_id, spec")
        B[f"all_{kind}_{t}"] = f"select entity_id, spec, p from {sel} union all select entity_id, spec, p from back_{kind}_{t}"


def mix2(a: str, b: str, keys: str, weight: float = MIX) -> str:
    return f"select {keys}, sum(p) as p from (select {keys}, {weight} * p as p from {a} union all select {keys}, {1 - weight} * p from {b}) group by all"


def compose(sel: str, voc: str) -> str:
    return f"select entity_id, word, sum(s.p * v.p) as p from ({sel}) s join ({voc}) v using (spec) group by all"


def model(code: str, kind: str) -> str:
    """Adds the blocks of a model's postings and returns their name."""
    name = "post_" + re.sub(r"\W", "_", code) + "_" + kind
    if name in B:
        return name
    specs = "full" if kind == "full" else "lean"
    base, *plus = code.split("+")
    m, *tilde = base.split("~")
    sigma = SIGMA
    if m == "doc":
        mixed, sigma = f"select entity_id, word, p from doc_{kind}", 0.0
    else:
        if m in ("even", "rare"):
            sel, voc = f"{m}_{specs}", f"select * from spectext_{specs}"
        elif m == "pool":
            sel, voc = "even_lean", f"select * from share_{kind}"
        else:
            run = "map" if m == "emprior" else "em"
            sel, voc = f"all_{run}_{kind}", f"select * from voc3_{run}_{kind}"
        if m in ("pool", "em", "emprior"):
            voc = f"select spec, word, p from ({voc}) union all select spec, word, p from spectext_lean where spec not in (select spec from ({voc}))"
        sel = f"select entity_id, spec, p from {sel}"
        if tilde:
            sel = mix2(f"({sel})", f"rare_{specs}", "entity_id, spec")
        mixed = compose(sel, voc)
        if plus:
            mixed = mix2(f"({mixed})", f"doc_{kind}", "entity_id, word")
    B["mix" + name[4:]] = mixed
    B[name] = f"select word, entity_id, m.p, ln(1 + {1 - LAM} * m.p / ({LAM} * g.p)) as gain from mix{name[4:]} m join bg_{kind} g using (word) where m.p > {sigma!r}"
    return name


def gains(code: str, kind: str, q: str | None = None) -> str:
    return f"select query_id, entity_id, sum(qtf * gain) as score from q_{q or kind} join {model(code, kind)} using (word) group by all"


def topk(scores: str, by: str = "query_id") -> str:
    return f"select * from (select *, row_number() over (partition by {by} order by round(score, 9) desc, entity_id) as rank from ({scores})) where rank <= {K}"


def aspects(kind: str, how: str) -> str:
    s = {"raw": "s", "per_word": "s / size", "minmax": "s / max(s) over w", "likelihood": "exp(s) / sum(exp(s)) over w"}[how]
    post = model("doc", kind)
    return (
        f"select query_id, entity_id, sum(s) / any_value(aspects) as score from (select query_id, aspect_no, entity_id, {s} as s from "
        f"(select query_id, aspect_no, entity_id, sum(qtf * gain) as s from qa_{kind} join {post} using (word) group by all) join (select query_id, aspect_no, sum(qtf) as size from qa_{kind} group by all) using (query_id, aspect_no) "
        f"window w as (partition by query_id, aspect_no)) join (select query_id, count(distinct aspect_no) as aspects from qa_{kind} group by 1) using (query_id) group by query_id, entity_id"
    )


def rank(code: str, kind: str) -> str:
    name = "rank_" + re.sub(r"\W", "_", code) + "_" + kind
    if name not in B:
        s = aspects(kind, "minmax") if code == "aspects" else gains(code, kind)
        if kind == "log":
            s = f"select s.* from ({s}) s join (select distinct entity_id, category from lean) using (entity_id) join (select distinct query_id, category from wanted_log) using (query_id, category)"
        B[name] = topk(s)
    return name


SPEC = ["doc", "aspects", "even", "rare", "even+doc", "rare+doc"]
TEXT = ["doc", "aspects", "pool", "em", "emprior", "pool~rare", "em~rare", "emprior~rare", "pool+doc", "em+doc", "emprior+doc", "pool~rare+doc", "em~rare+doc", "emprior~rare+doc"]
LOG_SPEC = ["doc", "even", "rare", "even+doc", "rare+doc"]
LOG_TEXT = ["doc", "pool", "pool~rare", "emprior", "emprior~rare", "emprior~rare+doc"]


def experiment(name: str, codes: list[str], kind: str, specs: str, lists: dict[str, str]) -> None:
    """Blocks runs_, grades_, ndcg_ of an experiment; lists: code -> block of its ranking."""
    B[f"runs_{name}"] = " union all ".join(f"select '{c}' as code, query_id, entity_id, rank from {lists[c]}" for c in codes)
    place = lambda col: "coalesce(" + ", ".join(f"case when w.attribute = '{a}' then list_position({names!r}, {col}) end" for a, (_, names) in (("size", SIZE), ("price", PRICE))) + ")"
    credit = f"case when w.value = s.value then 1.0 when abs({place('w.value')} - {place('s.value')}) = 1 then 0.5 else 0.0 end"
    B[f"grades_{name}"] = (
        f"select query_id, entity_id, floor(4 * sum(credit) / count(*))::int as grade from (select p.query_id, p.entity_id, w.aspect_no, max({credit}) as credit from "
        f"(select distinct query_id, entity_id from runs_{name}) p join wanted_{kind} w using (query_id) left join {specs} s on s.entity_id = p.entity_id and s.attribute = w.attribute group by all) group by all"
    )
    for gname, g in (("exp", "pow(2, coalesce(grade, 0)) - 1"), ("lin", "coalesce(grade, 0)::double")):
        d = ", ".join(f"sum(case when rank <= {k} then ({g}) / log2(rank + 1) else 0 end) as d{k}" for k in (5, 10, 20))
        B[f"ndcg_{gname}_{name}"] = (
            f"select c.code, i.query_id, k, coalesce(case k when 5 then a.d5 / i.d5 when 10 then a.d10 / i.d10 else a.d20 / i.d20 end, 0) as ndcg from "
            f"(select query_id, {d} from (select *, row_number() over (partition by query_id order by grade desc) as rank from grades_{name}) group by query_id) i cross join (select distinct code from runs_{name}) c cross join (values (5), (10), (20)) v(k) "
            f"left join (select code, query_id, {d} from runs_{name} left join grades_{name} using (query_id, entity_id) group by all) a on a.code = c.code and a.query_id = i.query_id where i.d20 > 0"
        )


def means(name: str, kind: str, ks: str) -> str:
    hard = f"(select distinct query_id, hard from wanted_{kind})"
    return (
        f"select code, k::int as k, 'all' as subset, round(avg(ndcg), 6) as ndcg from ndcg_exp_{name} where k in ({ks}) group by all "
        f"union all select code, k::int, 'hard', round(avg(ndcg), 6) from ndcg_exp_{name} join {hard} using (query_id) where hard and k in ({ks}) group by all"
    )


experiment("spec", SPEC, "full", "full", {c: rank(c, "full") for c in SPEC})
experiment("text", TEXT, "text", "lean", {c: rank(c, "text") for c in TEXT})
experiment("log", LOG_TEXT, "log", "lean", {c: rank(c, "log") for c in LOG_TEXT})
_in_category = "join (select distinct entity_id, category from lean) using (entity_id) join (select distinct query_id, category from wanted_log) using (query_id, category)"
for c in LOG_SPEC:
    B["rank_" + re.sub(r"\W", "_", c) + "_logspec"] = topk(f"select s.* from ({gains(c, 'lean', 'log')}) s {_in_category}")
experiment("logspec", LOG_SPEC, "log", "lean", {c: "rank_" + re.sub(r"\W", "_", c) + "_logspec" for c in LOG_SPEC})

# facets and annotation
B["facet_mass"] = "select split_part(spec, '=', 1) as attribute, sum(p) as p from marg_map_text group by 1"
B["facet_terms"] = (
    f"select query_id, split_part(spec, '=', 1) as attribute, ln(m.p) + const + coalesce(gain, 0) as l from marg_map_text m cross join (select query_id, sum(qtf * ln({LAM} * p)) as const from q_text join bg_text using (word) group by 1) c "
    f"left join (select query_id, spec, sum(qtf * ln(1 + {1 - LAM} * v.p / ({LAM} * b.p))) as gain from voc3_map_text v join q_text using (word) join bg_text b using (word) group by all) g using (query_id, spec) where m.p > 0"
)
B["query_facets"] = "select query_id, attribute, any_value(top) + ln(sum(exp(l - top))) as log_p from (select *, max(l) over (partition by query_id, attribute) as top from facet_terms) group by all"
B["facet_ranks"] = "select *, row_number() over (partition by query_id order by round(log_p, 9) desc, attribute) as rank from query_facets"
B["sword_n"] = f"select entity_id, sent_no, word, count(*) as n from (select entity_id, sent_no, {words_of('sentence')} as word from sentences) group by all"
B["annotated"] = (
    f"select * from (select *, row_number() over (partition by entity_id, sent_no order by round(log_p, 9) desc, spec) as rank from (select s.entity_id, s.sent_no, l.spec, ln(l.p) + coalesce(const, 0) + coalesce(gain, 0) as log_p from sentences s "
    f"join sel3_map_text l using (entity_id) left join (select entity_id, sent_no, sum(n * ln({LAM} * p)) as const from sword_n join bg_text using (word) group by all) c using (entity_id, sent_no) "
    f"left join (select w.entity_id, w.sent_no, v.spec, sum(n * ln(1 + {1 - LAM} * v.p / ({LAM} * b.p))) as gain from sword_n w join bg_text b using (word) join sel3_map_text e using (entity_id) join voc3_map_text v on v.spec = e.spec and v.word = w.word where e.p > 0 group by all) g "
    f"on g.entity_id = s.entity_id and g.sent_no = s.sent_no and g.spec = l.spec where l.p > 0)) where rank = 1"
)


def with_blocks(sql: str) -> str:
    """The statement with all blocks that it names, directly or through others, in an order that works."""
    order: list[str] = []

    def visit(text: str) -> None:
        for name in dict.fromkeys(re.findall(r"\b[a-z]\w*\b", text)):
            if name in B and name not in order and name not in visiting:
                visiting.add(name)
                visit(B[name])
                order.append(name)

    visiting: set[str] = set()
    visit(sql)
    head = ",\n".join(f"{n} as ({B[n]})" for n in order)
    return f"with {head}\n{sql}" if order else sql


def r6(cols: str, name: str = "p") -> str:
    return f"{cols}, round({name}, 6) as {name}"


B["popular"] = "select p_partkey::bigint as entity_id, (coalesce(n, 0) + 1) / (sum(coalesce(n, 0) + 1) over ()) as p from part left join (select l_partkey, count(*) as n from lineitem group by 1) on l_partkey = p_partkey"
RANKED = "query_id::int as query_id, rank::int as rank, entity_id, round(score, 6) as score"
_view = "case when event_type = 'view' then event_id end"
SQL: dict[str, str] = {
    "scan_parts": "select p_partkey as entity_id, p_brand, p_size from part where p_size > 25",
    "event_props": "select event_id, event_type, k from props",
    "page_specs": "select page_id as entity_id, attribute, value from (select page_id, unnest(['scheme', 'suffix', 'tracked']) as attribute, unnest([regexp_extract(url, '^([a-z]+)://', 1), regexp_extract(regexp_extract(url, '^[a-z]+://([^/?#:]*)', 1), '([^.]*)$', 1), case when contains(url, '?') then 'yes' else 'no' end]) as value from pages) where value <> ''",
    "specs_parts": "select entity_id, category, attribute, value, spec from full_",
    "specs_docs": "select entity_id, attribute, value, spec from docspecs",
    "specs_wide": "select entity_id, " + ", ".join(f"max(value) filter (attribute = '{a}') as {a}" for a in ("colour", "kind", "brand", "type", "size", "price")) + " from lean group by entity_id",
    "size_bands": f"select {band('p_size', *SIZE)} as band, count(*) as n from part group by 1",
    "token_counts": f"select doc_id, word, count(*) as n from (select doc_id, {words_of('text')} as word from documents) group by all",
    "sentence_counts": "select doc_id, len(list_filter(string_split_regex(coalesce(text, ''), '[.!?\\n]+'), lambda s: trim(s) <> ''))::bigint as n from documents",
    "spec_text": "select distinct spec, attribute || ' ' || value as text from lean",
    "query_words": "select query_id::int as query_id, word, qtf from q_full",
    "review_sentences": "select entity_id, sent_no, sentence, true_spec from sentences",
    "click_text": "select entity_id, form, text, clicks from clicktext",
    "tokens_by_spec": "select spec, sum(n)::bigint as n from lean join bag_text using (entity_id) group by spec",
    "spec_frequency": "select * from freq_full",
    "seen_entities": "select distinct entity_id from bag_text",
    "unseen_entities": "select distinct entity_id from lean where entity_id not in (select entity_id from bag_text)",
    "spec_cube": "select attribute, category, count(*) as n from lean group by cube (attribute, category)",
    "specs_nulls": "select p_partkey as entity_id, 'colour=' || split_part(p_name, ' ', 1) as spec from part where p_partkey % 3 = 2 union all select p_partkey, 'kind=' || split_part(p_name, ' ', 2) from part where p_size <= 25",
    "specs_from_map": "select entity_id, spec from lean",
    "packed_specs": "select entity_id, count(*) as n, min(spec) as first_spec from lean group by entity_id",
    "range_band_join": f"select {band('p_retailprice', *PRICE)} as band, count(*) as n from part group by 1",
    "clicks_after_views": "select c.event_id as click_id, v.event_id as view_id from props c join props v on c.user_id = v.user_id and c.event_type = 'click' and v.event_type = 'view' and c.ts >= v.ts and c.ts <= v.ts + interval 30 minutes",
    "asof_view": f"select event_id as click_id, view_id from (select *, last_value({_view} ignore nulls) over (partition by user_id order by ts, case when event_type = 'view' then 0 else 1 end, event_id rows between unbounded preceding and current row) as view_id from props where event_type in ('click', 'view')) where event_type = 'click'",
    "clicks_tumbling": "select date_trunc('hour', ts) as start, date_trunc('hour', ts) + interval 1 hour as \"end\", count(*) as n from events where event_type = 'click' group by 1, 2",
    "clicks_sliding": "select s as start, s + interval 1 hour as \"end\", count(*) as n from (select time_bucket(interval 30 minutes, ts) - o * interval 30 minutes as s from events, (values (0), (1)) v(o) where event_type = 'click') group by 1, 2",
    "prior_popularity": "select entity_id, round(p, 6) as p from popular",
    "background": f"select {r6('word')} from bg_text",
    "sel_even": f"select {r6('entity_id, spec')} from even_full",
    "sel_rare": f"select {r6('entity_id, spec')} from rare_full",
    "pair_prior": "select spec, round(1.0::double / count(*) over (), 6) as p_spec, round(1.0::double / n_entities, 6) as p_entity_given_spec from freq_full",
    "voc_spec_text": f"select {r6('spec, word')} from spectext_full",
    "voc_pooled": f"select {r6('spec, word')} from pooled_text",
    "voc_pooled_share": "select spec, word, round(p + 1e-10, 6) as p from share_text",
    "doc_text_only": f"select entity_id, word, round(p, 6) as p from ({norm('select entity_id, word, n as w from bag_text', 'entity_id', 'entity_id, word')})",
    "compose_entity_words": f"select entity_id, word, round(p, 6) as p from ({compose('select * from rare_lean', 'select * from spectext_lean')})",
    "em_init_voc": "select spec, word, round(p + 1e-10, 6) as p from voc0_em_text",
    "em_sel": f"select {r6('entity_id, spec')} from sel3_em_text",
    "em_voc": f"select {r6('spec, word')} from voc3_em_text",
    "map_sel": f"select {r6('entity_id, spec')} from sel3_map_text",
    "map_voc": f"select {r6('spec, word')} from voc3_map_text",
    "text_loglik": f"select round(sum(n * ln({LAM} * bg + {1 - LAM} * mix)), 6) as loglik from (select f.entity_id, f.word, any_value(n) as n, any_value(bg) as bg, sum(s.p * v.p) as mix from frame_text f join voc3_em_text v using (spec, word) join sel3_em_text s using (entity_id, spec) group by all)",
    "pair_marginal": f"select {r6('spec')} from marg_em_text",
    "sel_backoff": f"select {r6('entity_id, spec')} from back_em_text",
    "mix_selection": f"select entity_id, spec, round(p, 6) as p from ({mix2('even_lean', 'rare_lean', 'entity_id, spec')})",
    "mix_voc": f"select spec, word, round(p, 6) as p from ({mix2('voc3_em_text', 'spectext_lean', 'spec, word')})",
    "mix_document": f"select entity_id, word, round(p, 6) as p from {'mix' + model('rare+doc', 'lean')[4:]}",
    "attr_occurrence": "select sid, attribute, round(occ, 6) as occ from occ",
    "npmi": "select attribute, word, round(i, 6) + 0.0::double as i from npmi",
    "prior_cooccurrence": f"select {r6('attribute, word')} from prior_text",
    "em_pair_posterior": "select entity_id, word, spec, round(pair_post, 6) as pair_post from r1_em_text",
    "em_bg_posterior": "select distinct entity_id, word, round(bg_post, 6) as bg_post from (select entity_id, word, any_value(bg_post) as bg_post from r1_em_text group by all)",
    "score_unsmoothed": "select query_id::int as query_id, entity_id, round(sum(qtf * ln(p)), 6) as score from q_full q join mix_rare_full using (word) group by query_id, entity_id having count(*) = (select count(*) from q_full z where z.query_id = q.query_id)",
    "score_full": f"select query_id::int as query_id, e.entity_id, round(sum(qtf * ln({1 - LAM} * coalesce(m.p, 0) + {LAM} * b.p)), 6) as score from q_full q join bg_full b using (word) cross join (select distinct entity_id from full_) e left join mix_rare_full m on m.entity_id = e.entity_id and m.word = q.word group by all",
    "index_postings": "select word, entity_id, round(p, 6) as p, round(gain, 6) as gain from post_rare_full",
    "search_topk": f"select {RANKED} from {rank('rare', 'full')}",
    "query_constant": f"select query_id::int as query_id, round(sum(qtf * ln({LAM} * p)), 6) as alpha from q_full join bg_full using (word) group by query_id",
    "candidates": "select query_id::int as query_id, count(distinct entity_id) as n from q_full join post_rare_full using (word) group by query_id",
    "rank_ties": "select query_id::int as query_id, entity_id, rank() over (partition by query_id order by round(score, 6) desc)::int as rank, dense_rank() over (partition by query_id order by round(score, 6) desc)::int as dense from rank_rare_full",
    "structured_filter": "select entity_id from full_ where (attribute, value) in (('size', 'giant'), ('price', 'premium')) group by entity_id having count(distinct spec) = 2",
    "mix_scores": "select " + RANKED + " from (" + topk(f"select query_id, entity_id, sum(score) as score from (select query_id, entity_id, {MIX} * score as score from ({gains('rare', 'full')}) union all select query_id, entity_id, {1 - MIX} * score from ({gains('doc', 'full')})) group by all") + ")",
    "rank_with_prior": "select " + RANKED + " from (" + topk(f"select query_id, entity_id, score + ln(p) as score from ({gains('rare', 'full')}) join popular using (entity_id)") + ")",
    "facets_static": "select attribute, round(p, 6) as p, rank::int as rank from (select *, row_number() over (order by round(p, 9) desc, attribute) as rank from facet_mass) where rank <= 10",
    "facets_bottom": "select attribute, round(p, 6) as p, rank::int as rank from (select *, row_number() over (order by round(p, 9), attribute) as rank from facet_mass) where rank <= 10",
    "facets_query": "select query_id::int as query_id, attribute, round(log_p, 6) as log_p, rank::int as rank from facet_ranks",
    "annotate_sentences": "select entity_id, sent_no, spec, round(log_p, 6) as log_p, rank::int as rank from annotated",
    "annotation_summary": "select split_part(spec, '=', 1) as attribute, count(*) as n from annotated group by 1",
    "annotation_accuracy": "select count(*) as n, round(avg((spec = true_spec)::int), 6) as accuracy from annotated join sentences using (entity_id, sent_no)",
    "facet_hits": "select focuses, count(*) as n, count(*) filter (best = 1) as first, count(*) filter (worst <= greatest(focuses, 2)) as found from (select query_id, count(*) as focuses, min(rank) as best, max(rank) as worst from facet_ranks join (select distinct query_id, attribute from wanted_text) using (query_id, attribute) group by query_id) group by focuses",
    "facet_drift": "select month, attribute, rank::int as rank, (rank - lag(rank) over (partition by attribute order by month))::int as moved from (select *, row_number() over (partition by month order by round(mass, 9) desc, attribute) as rank from (select date_trunc('month', ts)::timestamp as month, split_part(spec, '=', 1) as attribute, sum(p) as mass from props join rare_lean on entity_id = k where event_type = 'click' group by all))",
    "ndcg_linear": "select code, query_id::int as query_id, 10 as k, round(ndcg, 6) as ndcg from ndcg_lin_spec where k = 10",
    "mean_ndcg": means("spec", "full", "10"),
    "table_specs_only": means("spec", "full", "5, 10, 20"),
    "table_with_reviews": means("text", "text", "5, 10, 20"),
    "table_log_specs": means("logspec", "log", "5, 10"),
    "table_log_text": means("log", "log", "5, 10"),
    "ndcg_rollup": "select code, hard, round(avg(ndcg), 6) as ndcg, count(*) as n from ndcg_exp_spec join (select distinct query_id, hard from wanted_full) using (query_id) where k = 10 group by rollup (code, hard)",
    "judgment_pool": "select distinct query_id::int as query_id, entity_id from runs_spec",
    "grades": "select query_id::int as query_id, entity_id, grade from grades_spec",
    "running_dcg": "select query_id::int as query_id, rank::int as rank, round(sum((pow(2, coalesce(grade, 0)) - 1) / log2(rank + 1)) over (partition by query_id order by rank), 6) as dcg from rank_rare_full left join grades_spec using (query_id, entity_id)",
    "pool_overlap": "select query_id::int as query_id, entity_id from rank_rare_full intersect select query_id::int, entity_id from rank_doc_full",
    "pool_difference": "select query_id::int as query_id, entity_id from rank_rare_full except all select query_id::int, entity_id from rank_doc_full",
    "sigma_sweep_postings": "select e::int as exponent, (select count(*) from mix_rare_full where p > pow(10.0::double, e)) as postings from (values (-1), (-2), (-3), (-4), (-5), (-6)) v(e)",
    "index_stats": "select count(*) as words, sum(n)::bigint as postings, max(n) as longest from (select word, count(*) as n from post_rare_full group by word)",
    "paired_t": "select k::int as k, count(*) as n, round(avg(d), 6) as mean_diff, round(case when stddev_samp(d) > 1e-12 then avg(d) / (stddev_samp(d) / sqrt(count(*))) end, 6) as t from (select k, a.ndcg - b.ndcg as d from ndcg_exp_spec a join ndcg_exp_spec b using (query_id, k) where a.code = 'rare+doc' and b.code = 'even') group by k",
    "collection_stats": "select (select count(distinct entity_id) from full_) as entities, round((select count(*) from full_) / (select count(distinct entity_id) from full_), 6) as specs_per_entity, (select count(distinct query_id) from q_full) as queries, round((select sum(qtf) from q_full) / (select count(distinct query_id) from q_full), 6) as words_per_query, (select count(distinct entity_id) from bag_text) as with_text",
    "rank_category_filter": "select " + RANKED + " from rank_rare_logspec",
}
for k in (5, 10, 20):
    SQL[f"ndcg_at_{k}"] = f"select code, query_id::int as query_id, {k} as k, round(ndcg, 6) as ndcg from ndcg_exp_spec where k = {k}"
for c in SPEC:
    SQL["rank_" + re.sub(r"\W", "_", c)] = f"select {RANKED} from {rank(c, 'full')}"
for c in TEXT:
    n = "rank_" + re.sub(r"\W", "_", c)
    SQL[n if n not in SQL else n + "_text"] = f"select {RANKED} from {rank(c, 'text')}"
for how in ("raw", "per_word", "likelihood"):
    SQL[f"aspects_{how}"] = f"select {RANKED} from ({topk(aspects('full', how))})"

# the pairs of parts with their category as one more
B["typed"] = "select entity_id, spec, attribute, value from lean union all select distinct entity_id, 'category=' || category, 'category', category from lean where category is not null"
B["sw_typed"] = f"select spec, word, count(*) as n from (select spec, {words_of('attribute || chr(32) || value')} as word from (select distinct spec, attribute, value from typed)) group by all"
B["bag_typed"] = "select entity_id, word, sum(n)::double as n from typed join sw_typed using (spec) group by all"
B["bg_typed"] = "select word, sum(n) / (select sum(n) from bag_typed) as p from bag_typed group by word"
B["rare_typed"] = norm("select entity_id, spec, 1.0::double / count(*) over (partition by spec) as w from typed", "entity_id", "entity_id, spec")
B["spectext_typed"] = norm("select spec, word, n::double as w from sw_typed", "spec", "spec, word")
B["mix_typed"] = compose("select * from rare_typed", "select * from spectext_typed")
SQL["rank_type_as_spec"] = "select " + RANKED + " from (" + topk(f"select query_id, entity_id, sum(qtf * ln(1 + {1 - LAM} * m.p / ({LAM} * b.p))) as score from q_full join mix_typed m using (word) join bg_typed b using (word) where m.p > {SIGMA!r} group by all") + ")"

SQL["conv_specs"] = (
    "select conv_id as entity_id, 'turns=' || case when count(*) < 4 then 'few' when count(*) < 7 then 'some' else 'many' end as spec from conversations group by conv_id "
    "union all select conv_id, 'system=' || case when count(*) filter (role = 'system') > 0 then 'yes' else 'no' end from conversations group by conv_id"
)
SQL["conv_tokens"] = f"select entity_id, kind, word, count(*) as n from (select conv_id as entity_id, case role when 'user' then 'user' else 'reply' end as kind, {words_of('text')} as word from conversations where role in ('user', 'assistant')) group by all"
SQL["passage_hits"] = "select item_id, doc_id from documents d join benchmark b on contains(d.text, b.text)"
SQL["rank_soft_category"] = "select " + RANKED + " from (" + topk(
    f"select query_id, entity_id, score + ln(case when q.category = l.category then 1.0 else 0.1 end) as score from ({gains('rare', 'lean', 'log')}) s join (select distinct entity_id, category from lean) l using (entity_id) join (select distinct query_id, category from wanted_log) q using (query_id)"
) + ")"
SQL["unseen_share"] = "select code, count(*) as n, count(*) filter (entity_id not in (select entity_id from bag_text)) as unseen from runs_text group by code"

# logged queries with their category as one more wanted pair
B["wanted_ltype"] = "select * from wanted_log union all select distinct query_id, false, 7, category, 'kind', category, 'kind=' || category, category from wanted_log where query_id not in (select query_id from wanted_log where attribute = 'kind')"
B["q_ltype"] = f"select query_id, word, count(*) as qtf from (select query_id, {words_of('aspect_text')} as word from wanted_ltype) group by all"
for name, codes, kind in (("ltypespec", LOG_SPEC, "lean"), ("ltypetext", LOG_TEXT, "log")):
    for c in codes:
        B["rank_" + re.sub(r"\W", "_", c) + "_" + name] = topk(gains(c, kind, "ltype"))
    experiment(name, codes, "ltype", "lean", {c: "rank_" + re.sub(r"\W", "_", c) + "_" + name for c in codes})
SQL["table_log_specs_typed"] = means("ltypespec", "ltype", "5, 10")
SQL["table_log_text_typed"] = means("ltypetext", "ltype", "5, 10")


def significance(name: str, kind: str) -> str:
    v = f"(select n.*, unnest(case when hard then ['all', 'hard'] else ['all'] end) as subset from ndcg_exp_{name} n join (select distinct query_id, hard from wanted_{kind}) using (query_id))"
    t = f"select a.code as better, b.code as than, subset, k::int as k, avg(a.ndcg - b.ndcg) as mean_diff, case when stddev_samp(a.ndcg - b.ndcg) > 1e-12 then avg(a.ndcg - b.ndcg) / (stddev_samp(a.ndcg - b.ndcg) / sqrt(count(*))) end as t from {v} a join {v} b using (query_id, k, subset) where a.code <> b.code group by all"
    return f"select better, than, subset, k, round(mean_diff, 6) as mean_diff, round(t, 6) as t, count(*) filter (t >= 2.0) over (partition by better, than, subset) = 3 as all_cuts from ({t}) where mean_diff > 1e-9"


SQL["structured_numeric"] = "select p_partkey::bigint as entity_id from part where p_size >= 20 and p_retailprice < 950 and p_type = (select min(p_type) from part)"
SQL["significance_specs"] = significance("spec", "full")
SQL["significance_text"] = significance("text", "text")
_unseen = "entity_id not in (select entity_id from bag_text)"
B["runs_unseen"] = f"select code, query_id, entity_id, row_number() over (partition by code, query_id order by rank) as rank from runs_text where {_unseen}"
B["grades_unseen"] = f"select * from grades_text where {_unseen}"
_d10 = "sum(case when rank <= 10 then (pow(2, coalesce(grade, 0)) - 1) / log2(rank + 1) else 0 end) as d10"
SQL["unseen_ndcg"] = (
    f"select code, count(*) as n, round(avg(coalesce(a.d10, 0) / i.d10), 6) as ndcg from (select query_id, {_d10} from (select *, row_number() over (partition by query_id order by grade desc) as rank from grades_unseen) group by query_id) i "
    f"cross join (select distinct code from runs_unseen) c left join (select code, query_id, {_d10} from runs_unseen left join grades_unseen using (query_id, entity_id) group by all) a using (code, query_id) where i.d10 > 0 group by code"
)
SQL["postings_read"] = "select query_id::int as query_id, count(*) as n, 'rare' as code from q_full join post_rare_full using (word) group by query_id union all select query_id::int, count(*), 'doc' from q_full join post_doc_full using (word) group by query_id"
_true = "select spec, 'v' || substr(md5(spec || i::varchar), 1, 6) as word, -0.25::double as p from (select distinct spec from lean), range(4) as r(i)"
SQL["recovery"] = " union all ".join(
    f"select spec, round(sum(abs(d)) / 2, 6) as distance, '{c}' as code from (select spec, word, sum(p) as d from (select spec, word, p from voc3_{c}_text union all select * from ({_true}) where spec in (select spec from voc3_{c}_text)) group by all) group by spec"
    for c in ("em", "map")
)


def sweep(code: str, kind: str, name: str) -> str:
    mix = "mix" + model(code, kind)[4:]
    hits = (
        f"select e, query_id, entity_id, sum(qtf * ln(1 + {1 - LAM} * m.p / ({LAM} * b.p))) as score, count(*) as n from q_{kind} join {mix} m using (word) join bg_{kind} b using (word), "
        f"(values (-1, 0.1::double), (-2, 0.01::double), (-3, 0.001::double), (-4, 0.0001::double), (-5, 0.00001::double), (-6, 0.000001::double)) v(e, cut) where m.p > cut group by all"
    )
    got = f"select e, query_id, {_d10} from ({topk(hits, 'e, query_id')}) left join grades_{name} using (query_id, entity_id) group by all"
    best = f"select query_id, {_d10} from (select *, row_number() over (partition by query_id order by grade desc) as rank from grades_{name}) group by query_id"
    return (
        f"select c.e::int as exponent, round(avg(coalesce(a.d10, 0) / i.d10), 6) as ndcg, any_value(c.n)::bigint as postings_read from ({best}) i cross join (select e, sum(n) as n from ({hits}) group by e) c "
        f"left join ({got}) a on a.e = c.e and a.query_id = i.query_id where i.d10 > 0 group by c.e"
    )


SQL["sigma_sweep_accuracy"] = sweep("rare", "full", "spec")
SQL["sigma_sweep_text"] = f"select *, 'emprior~rare' as code from ({sweep('emprior~rare', 'text', 'text')}) union all select *, 'doc' from ({sweep('doc', 'text', 'text')})"
SQL["clicks_session"] = (
    "select user_id, min(ts) as start, max(ts) + interval 30 minutes as \"end\", count(*) as n from (select *, sum(head) over (partition by user_id order by ts, event_id) as s from "
    "(select *, case when ts - lag(ts) over (partition by user_id order by ts, event_id) < interval 30 minutes then 0 else 1 end as head from events where event_type = 'click')) group by user_id, s"
)

# `full` is a keyword: the block gets another name in every text
for n in list(B):
    B[n] = re.sub(r"\b(from|join) full\b(?! join| outer)", r"\1 full_", B[n])
B["full_"] = B.pop("full")
ORACLES = {n: with_blocks(s) for n, s in SQL.items()}
