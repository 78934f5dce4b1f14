"""SQL versions, for DuckDB, of the corpus queries that SQL can express on whole tables."""

_LOWER = "translate(coalesce(text,''),'ABCDEFGHIJKLMNOPQRSTUVWXYZ','abcdefghijklmnopqrstuvwxyz')"
_WORDS = rf"regexp_extract_all({_LOWER}, '[^\x00-\x2F\x3A-\x60\x7B-\x7F]+')"

OP4 = rf"""WITH d AS (SELECT doc_id, {_WORDS} w FROM documents), b AS (SELECT item_id, {_WORDS} w FROM benchmark),
win AS (SELECT DISTINCT item_id, least(10, len(w)) n, array_to_string(w[i:i+least(10,len(w))-1], ' ') t FROM b, LATERAL (SELECT unnest(range(1, greatest(len(w)-9,1)+1)) i) WHERE len(w) > 0),
g AS (SELECT doc_id, n, i, array_to_string(w[i:i+n-1], ' ') t FROM d, (SELECT DISTINCT n FROM win) s, LATERAL (SELECT unnest(range(1, len(w)-n+2)) i)),
m AS (SELECT doc_id, item_id, g.n, i FROM g JOIN win ON g.t = win.t AND g.n = win.n),
h AS (SELECT doc_id, count(DISTINCT p) n_hit FROM (SELECT doc_id, unnest(range(i, i+n)) p FROM m) GROUP BY 1),
t AS (SELECT doc_id, count(*) n_items, string_agg(s, ',' ORDER BY s) ids FROM (SELECT DISTINCT doc_id, item_id::VARCHAR s FROM m WHERE item_id IS NOT NULL) GROUP BY 1)
SELECT doc_id, CAST(len(w) AS BIGINT) n_words, coalesce(n_hit,0) n_hit, coalesce(n_items,0) n_items, sha256(coalesce(ids,'')) items_sha256, coalesce(n_hit,0) > 0 contaminated FROM d LEFT JOIN h USING (doc_id) LEFT JOIN t USING (doc_id)"""


def _kind(name: str, rank: int, pattern: str, group: int, keep: str) -> str:
    """Spans of one pattern: pieces between matches and the matches themselves give the positions."""
    return f"""SELECT doc_id, {rank} k, '{name}' kind, s, s + length(ms[i]) e FROM (SELECT *, unnest(range(1, len(ms)+1)) i FROM (SELECT doc_id, string_split_regex(text, '{pattern}') ps, regexp_extract_all(text, '{pattern}') ms, regexp_extract_all(text, '{pattern}', {group}) gs FROM x WHERE regexp_matches(text, '{pattern}'))), LATERAL (SELECT CAST(list_sum(list_transform(ps[1:i], lambda p: length(p))) + coalesce(list_sum(list_transform(ms[1:i-1], lambda p: length(p))),0) AS BIGINT) s) WHERE {keep}"""


OP2 = f"""WITH x AS (SELECT doc_id, coalesce(text,'') text FROM documents), f AS (
{_kind("assign", 0, '(?i:(password|passwd|secret|token|api_?key))["' + "''" + ']?\\x20*[:=]\\x20*["' + "''" + ']?([A-Za-z0-9+/_.=-]+)', 2, 'length(gs[i]) >= 6')}
UNION ALL {_kind("access", 1, "AKIA[A-Z0-9]+", 0, "length(gs[i]) >= 20")} UNION ALL {_kind("hex", 2, "[0-9a-f]+", 0, "length(gs[i]) >= 24")}
UNION ALL {_kind("key_header", 3, "-----BEGIN [A-Z ]{0,30}PRIVATE KEY-----", 0, "true")} UNION ALL {_kind("forge", 4, "gh[pousr]_[A-Za-z0-9]{36}", 0, "true")}
UNION ALL {_kind("webtoken", 5, "eyJ[A-Za-z0-9_-]{8,}[.]eyJ[A-Za-z0-9_-]{8,}[.][A-Za-z0-9_-]{8,}", 0, "length(gs[i]) >= 30")}),
a AS (SELECT doc_id, count(*) FILTER (WHERE k=0) n0, count(*) FILTER (WHERE k=1) n1, count(*) FILTER (WHERE k=2) n2, string_agg(kind||':'||s||':'||e, ',' ORDER BY s, k) FILTER (WHERE k < 3) t, string_agg(kind||':'||s||':'||e, ',' ORDER BY s, k) u FROM f GROUP BY 1)
SELECT doc_id, coalesce(n0,0) n_assign, coalesce(n1,0) n_access, coalesce(n2,0) n_hex, sha256(coalesce(t,'')) base_sha256, coalesce(u,'') spans FROM x LEFT JOIN a USING (doc_id)"""

OP8 = r"""WITH r AS (SELECT doc_id, coalesce('s'||source,'z') skey, CAST(len(regexp_extract_all(coalesce(text,''), '[^\x20\x09-\x0D]+')) AS BIGINT) size, ('0x'||substr(md5('7:'||coalesce(doc_id::VARCHAR,'')||':'||md5(coalesce(text,''))),1,13))::BIGINT h FROM documents),
s AS (SELECT skey, sum(size)::BIGINT source_size FROM r GROUP BY 1), w AS (SELECT *, [3.0::DOUBLE,1.0::DOUBLE,2.0::DOUBLE][CAST((row_number() OVER (ORDER BY skey)-1) % 3 + 1 AS INT)] w, 2.0::DOUBLE*source_size cap FROM s),
l AS (SELECT *, (1.5::DOUBLE*sum(source_size) OVER () - coalesce(sum(cap) OVER o,0.0)) / (sum(w) OVER () - coalesce(sum(w) OVER o,0.0)) lv FROM w WINDOW o AS (ORDER BY cap/w, skey ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING)),
t AS (SELECT skey, source_size, CASE WHEN lv <= cap/w THEN least(cap, max(lv) FILTER (WHERE lv <= cap/w) OVER () * w) ELSE cap END target FROM l),
c AS (SELECT *, least(CAST(round(target) AS BIGINT), source_size*2) reach FROM t),
a AS (SELECT *, coalesce(sum(size) OVER (PARTITION BY skey ORDER BY h, doc_id, size ROWS BETWEEN UNBOUNDED PRECEDING AND 1 PRECEDING),0) st FROM r)
SELECT doc_id, size, source_size, target, CAST(greatest(0, least(reach-st, size)) + greatest(0, least(reach-st-source_size, size)) AS BIGINT) taken FROM a JOIN c USING (skey)"""

_DIGITS = "regexp_replace(ms[i], '[^0-9]', '', 'g')"
_LUHN = f"list_sum(list_transform(range(1, length({_DIGITS}) + 1), lambda j: [0,1,2,3,4,5,6,7,8,9,0,2,4,6,8,1,3,5,7,9][1 + ({_DIGITS})[-j]::INT + 10 * ((j - 1) % 2)])) % 10 = 0"

#: The base columns of op 5; its further spans are a fitted model's.
OP5_BASE = f"""WITH x AS (SELECT doc_id, coalesce(text,'') text FROM documents), f AS (
{_kind("email", 0, "[A-Za-z0-9._%+-]+@[A-Za-z0-9-]+(?:[.][A-Za-z0-9-]+)+", 0, "true")}
UNION ALL {_kind("ip", 1, "[0-9]+[.][0-9]+[.][0-9]+[.][0-9]+", 0, "list_bool_and(list_transform(string_split(ms[i],'.'), lambda q: length(ltrim(q,'0')) <= 3 AND coalesce(TRY_CAST(ltrim(q,'0') AS INT),0) <= 255))")}
UNION ALL {_kind("card", 2, "[0-9](?:[ -]?[0-9])+", 0, f"length({_DIGITS}) BETWEEN 13 AND 19 AND {_LUHN}")}
UNION ALL {_kind("phone", 3, "[+][0-9][ ().0-9-]+[0-9]", 0, f"length({_DIGITS}) BETWEEN 9 AND 15")}),
a AS (SELECT doc_id, count(*) FILTER (WHERE k=0) n0, count(*) FILTER (WHERE k=1) n1, count(*) FILTER (WHERE k=2) n2, count(*) FILTER (WHERE k=3) n3, string_agg(kind||':'||s||':'||e, ',' ORDER BY k, s) t FROM f GROUP BY 1)
SELECT doc_id, coalesce(n0,0) n_email, coalesce(n1,0) n_ip, coalesce(n2,0) n_card, coalesce(n3,0) n_phone, sha256(coalesce(t,'')) base_sha256 FROM x LEFT JOIN a USING (doc_id)"""

OP3 = """WITH tab AS (SELECT list(v ORDER BY i) t FROM (SELECT i, list_reduce(list_prepend(i::BIGINT, [0,0,0,0,0,0,0,0]::BIGINT[]), lambda a, b: CASE WHEN a & 1 = 1 THEN xor(a >> 1, 3988292384) ELSE a >> 1 END) v FROM range(256) r(i))),
b AS (SELECT doc_id, list_transform(regexp_extract_all(hex(encode(coalesce(text,''))), '..'), lambda p: ('0x'||p)::BIGINT) l FROM documents),
c AS (SELECT doc_id, CAST(len(l) + 16 AS BIGINT) size, CAST(xor(list_reduce(list_prepend(4294967295::BIGINT, l), lambda a, b: xor(a >> 8, t[(xor(a, b) & 255) + 1])), 4294967295) AS BIGINT) text_crc32 FROM b, tab),
u AS (SELECT doc_id, j, ('0x'||substr(md5(coalesce(doc_id::VARCHAR,'')||':'||(j // 2)), 1 + 16 * (j % 2), 13))::BIGINT bits FROM (SELECT DISTINCT doc_id FROM documents), range(42) r(j)),
s AS (SELECT doc_id, j, bits, -1.0::DOUBLE / ln((bits + 0.5::DOUBLE) / 4503599627370496.0::DOUBLE) score FROM u),
k AS (SELECT doc_id, arg_max(j, score) FILTER (WHERE j < 40) shard, max(score) FILTER (WHERE j < 40) best, max(score) FILTER (WHERE j = 40) grown, max(bits) FILTER (WHERE j = 41) o FROM s GROUP BY 1)
SELECT doc_id, size, text_crc32, 'key' "law", CAST(shard AS INT) shard, row_number() OVER (PARTITION BY shard ORDER BY (o + text_crc32) % 64, o, text_crc32, size, doc_id) - 1 slot, CAST(CASE WHEN grown > best THEN 40 ELSE shard END AS INT) grown_shard FROM c JOIN k USING (doc_id)"""


def _quality() -> str:
    from .quality_rules import CLASSES, COMMON

    space, none = r"[\x20\x09-\x0D]", "[" + ",".join(["0::BIGINT"] * 12) + "]"
    quoted = lambda words: "[" + ",".join("'" + w + "'" for w in words) + "]"
    forms = {c: sorted({f(w) for w in ws for f in (str.lower, str.upper, str.capitalize)}) for c, ws in COMMON.items()}
    left = ["text"]
    for pattern in CLASSES.values():
        left.append(f"regexp_replace({left[-1]}, '{pattern.replace(chr(39), chr(39) * 2)}', '', 'g')")
    sizes = ["word_chars", *[f"length(l{i})" for i in range(1, len(left))]]
    steps = "".join(f", s{i} AS (SELECT *, regexp_replace({'text' if i == 1 else f'l{i - 1}'}, '{p.replace(chr(39), chr(39) * 2)}', '', 'g') l{i} FROM {'w' if i == 1 else f's{i - 1}'})" for i, p in enumerate(CLASSES.values(), 1))
    classes = "[" + ",".join([f"{a}-{b}" for a, b in zip(sizes, sizes[1:], strict=False)] + [sizes[-1]]) + "]"
    hist = "CASE lang " + " ".join(f"WHEN '{c}' THEN list_transform({quoted(ws)}, lambda k: CAST(len(list_filter(words, lambda x: list_contains({quoted(forms[c])}, x) AND lower(x) = k)) AS BIGINT))" for c, ws in COMMON.items()) + f" ELSE {none} END"
    shares = lambda c: f"list_transform({c}, lambda x: CASE WHEN list_sum({c}) > 0 THEN x::DOUBLE / list_sum({c}) ELSE 0.0 END)"
    part = lambda a, m: f"CASE WHEN {a} > 0 THEN {a} * log2({a} / ({m})) ELSE 0.0 END"
    js = lambda p, q, n: f"sqrt(greatest(0.0, list_sum(list_transform(range(1, {n + 1}), lambda i: ({part(f'{p}[i]', f'({p}[i]+{q}[i])/2')} + {part(f'{q}[i]', f'({p}[i]+{q}[i])/2')}) / 2))))"
    pooled = lambda c, n: "[" + ",".join(f"sum({c}[{i}])::DOUBLE" for i in range(1, n + 1)) + "]"
    return f"""WITH r AS (SELECT row_number() OVER () id, doc_id, coalesce(text,'') text, CASE WHEN lower(lang) IN ('en','de','fr','es') THEN lower(lang) ELSE '' END lang FROM documents),
w AS (SELECT *, regexp_extract_all(text, '[^\\x20\\x09-\\x0D]+') words, length(regexp_replace(text, '{space}', '', 'g')) word_chars FROM r){steps},
g AS (SELECT id, i, array_to_string(words[i:i+4], ' ') t FROM w, LATERAL (SELECT unnest(range(1, len(words)-3)) i)), tw AS (SELECT id, i FROM (SELECT *, count(*) OVER (PARTITION BY id, t) k FROM g) WHERE k > 1), cv AS (SELECT id, count(DISTINCT p) n FROM (SELECT id, unnest(range(i, i+5)) p FROM tw) GROUP BY 1),
m AS (SELECT s5.id, doc_id, lang, CAST(len(words) AS BIGINT) n_words, CAST(word_chars AS BIGINT) word_chars, CAST(len(regexp_extract_all(text, '[#*$%&|<>]')) AS BIGINT) n_symbols, list_filter(string_split(text, chr(10)), lambda x: regexp_matches(x, '[^\\x20\\x09-\\x0D]')) lines, coalesce(cv.n, 0) n_repeat_words, {classes} classes, {hist} h, CAST(len(list_filter(words, lambda x: regexp_full_match(x, '[\\p{{P}}\\p{{S}}]+'))) AS BIGINT) bare FROM s5 LEFT JOIN cv USING (id)),
b AS (SELECT *, list_concat(h, [bare, n_words - list_sum(h) - bare]) common, n_words < 10 OR 100 * n_repeat_words > 20 * n_words base_failed FROM m),
ref AS (SELECT lang, count(*) texts, {pooled('classes', 6)} rc, {pooled('common', 14)} rw FROM b WHERE NOT base_failed GROUP BY 1),
q AS (SELECT b.*, texts, {shares('classes')} pc, {shares('common')} pw, {shares('rc')} qc, {shares('rw')} qw FROM b LEFT JOIN ref USING (lang)),
j AS (SELECT *, CASE WHEN texts IS NOT NULL THEN {js('pc', 'qc', 6)} END jc, CASE WHEN texts IS NOT NULL THEN {js('pw', 'qw', 14)} END jw FROM q)
SELECT doc_id, n_words, word_chars, n_symbols, CAST(len(lines) - len(list_distinct(lines)) AS BIGINT) n_dup_lines, n_repeat_words, base_failed, NOT base_failed AND NOT coalesce(texts >= 20 AND ((word_chars >= 200 AND jc > 0.35) OR (n_words >= 50 AND jw > 0.3)), FALSE) kept, round(jc, 6) js_classes, round(jw, 6) js_common FROM j"""


OP7 = _quality()

ORACLES = {"op2_secret_scan": OP2, "op3_rendezvous_shards": OP3, "op4_benchmark_decontamination": OP4, "op7_quality_rules": OP7, "op8_source_mix": OP8}
