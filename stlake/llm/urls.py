"""URL filters: block rules spread over redirect and canonical-link equivalence.

Rules decide the pages they fit. Pages that name the same address, or are tied
by canonical links, meta refreshes or given redirects, form one component; a page without a
rule is blocked if its component has a blocked member and no explicitly allowed one.
"""

from __future__ import annotations

import html as entities
from collections.abc import Iterator

import pyarrow as pa
import regex
from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F

from stlake.llm.common import stage, tidy
from stlake.llm.graph import components

#: Fixed values: (verdict, host, path).
RULES = (("allow", "com", "/"), ("block", "example.com", "/en/"), ("allow", "www.example.com", "/en/"), ("block", "net", "/es/"), ("block", "net", "/fr/"))
_UPPER, _LOWER = "ABCDEFGHIJKLMNOPQRSTUVWXYZ", "abcdefghijklmnopqrstuvwxyz"
#: Pages without one of these words have no alias.
HINT = r"(?i)canonical|refresh|og:url"
#: Comments and code, which hold no tags, and the tags that may name an alias; a quoted value may hold ``>``.
TAG = regex.compile(r"""<!--.*?(?:-->|\Z)|<(script|style)\b.*?</\1\s*>|<(link|meta)(?=[\s/])((?:[^>=]++|=\s*+(?:"[^"]*+"|'[^']*+')?+)*+)>""", regex.I | regex.S)
ATTRIBUTE = regex.compile(r"""([^\s=>"'/]+)\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"']+))""")
REFRESH = regex.compile(r"""\s*[0-9.]+\s*[;,]\s*(?:url\s*=\s*)?["']?([^"']*)""", regex.I)
SCHEME = regex.compile(r"[A-Za-z][A-Za-z0-9+.-]*:")
ADDRESS = regex.compile(r"([^:]*:)//([^/?#]*)([^?#]*)(\?[^#]*)?", regex.S)


def targets(page: str) -> list[str]:
    """What the page's canonical links, refreshes and og:url tags name, entities decoded."""
    out = []
    for m in TAG.finditer(page):
        if m.group(2) is None:
            continue
        own: dict[str, str] = {}
        for name, *values in ATTRIBUTE.findall(m.group(3)):
            own.setdefault(name.lower(), entities.unescape(next((v for v in values if v), "")).strip())
        if m.group(2).lower() == "link":
            found = own.get("href") if "canonical" in own.get("rel", "").lower().split() else None
        elif own.get("http-equiv", "").lower() == "refresh":
            match = REFRESH.match(own.get("content", ""))
            found = match.group(1).strip() if match else None
        else:
            found = own.get("content") if own.get("property", own.get("name", "")).lower() == "og:url" else None
        if found:
            out.append(found)
    return out


def resolved(url: str, target: str) -> str | None:
    """The address that a target means on the page at ``url``; none for what is no address or only a place on the page."""
    page = ADDRESS.match(url)
    if page is None or target.startswith("#"):
        return None
    scheme, host, path, _ = page.groups()
    if target.startswith("//"):
        return scheme + target
    known = SCHEME.match(target)
    if known:
        return target if target.startswith("//", known.end()) else None
    if target.startswith("?"):
        return f"{scheme}//{host}{path}{target}"
    cut = regex.search(r"[?#]", target)
    rest = target[cut.start() :] if cut else ""
    own = target[: cut.start()] if cut else target
    if not own.startswith("/"):
        own = (path[: path.rfind("/") + 1] or "/") + own
    return f"{scheme}//{host}{plain(own)}{rest}"


def plain(path: str) -> str:
    """The path without dot segments."""
    out: list[str] = []
    steps = path[1:].split("/")
    for s in steps:
        if s == "..":
            del out[-1:]
        elif s != ".":
            out.append(s)
    if steps[-1] in (".", ".."):
        out.append("")
    return "/" + "/".join(out)


def parts(df: DataFrame, url: str) -> DataFrame:
    """Adds ``host``, ``path`` and ``key``, the address without scheme, fragment and closing slashes."""
    rest = F.when(F.instr(F.col("_url"), "://") > 0, F.expr("substr(_url, instr(_url, '://') + 3)"))
    df = df.withColumn("_url", F.col(url)).withColumn("_rest", rest)
    df = df.withColumns(
        {
            "host": F.coalesce(F.translate(F.regexp_extract("_rest", r"^[^/?#]*", 0), _UPPER, _LOWER), F.lit("")),
            "path": F.coalesce(F.regexp_extract("_rest", r"^[^/?#]*([^?#]*)", 1), F.lit("")),
            "_query": F.coalesce(F.regexp_extract("_rest", r"^[^?#]*(\?[^#]*)", 1), F.lit("")),
        }
    )
    key = F.when(F.col("host") != "", F.concat(F.col("host"), F.regexp_replace("path", "/+$", ""), F.col("_query")))
    return df.withColumn("key", key).drop("_url", "_rest", "_query")


def rule_columns(df: DataFrame, rules: tuple = RULES) -> DataFrame:
    """Adds ``rule`` and ``decision`` of the longest rule that fits, else nulls."""
    name, verdict = F.lit(None).cast("string"), F.lit(None).cast("string")
    for decision, host, path in sorted(rules, key=lambda r: len(r[1] + r[2])):
        fits = ((F.col("host") == host) | F.col("host").endswith("." + host)) & F.col("path").startswith(path)
        name = F.when(fits, F.lit(host + path)).otherwise(name)
        verdict = F.when(fits, F.lit(decision)).otherwise(verdict)
    return df.withColumns({"rule": name, "decision": verdict})


def alias_edges(pages: DataFrame) -> DataFrame:
    """(a, b) keys that the pages' canonical links, refreshes and og:url tags tie; relative targets are resolved against the page's address."""

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for at in range(0, batch.num_rows, 256):
                part, a, b = batch.slice(at, 256), [], []
                for key, url, page in zip(*(part.column(k) for k in range(3)), strict=True):
                    found = [full for t in targets(page.as_py()) if (full := resolved(url.as_py(), t))]
                    a += [key.as_py()] * len(found)
                    b += found
                yield pa.RecordBatch.from_arrays([pa.array(a, pa.string()), pa.array(b, pa.string())], ["a", "target"])
        tidy()

    named = pages.where(F.col("key").isNotNull() & F.col("html").rlike(HINT)).select("key", "url", "html")
    return parts(named.mapInArrow(run, "a string, target string"), "target").select("a", F.col("key").alias("b"), F.col("host").alias("host"), "path")


def _key_components(edges: DataFrame) -> DataFrame:
    """(key, comp) of the edges' keys. Keys go through the rounds as 64-bit hashes; should two share one, as they are."""
    named = edges.select(F.explode(F.array("a", "b")).alias("key")).distinct().withColumn("node", F.xxhash64("key"))
    if not named.groupBy("node").agg((F.min("key") != F.max("key")).alias("shared")).where("shared").isEmpty():
        return components(edges.select("a", "b")).select(F.col("node").alias("key"), "comp")
    comps = components(edges.select(F.xxhash64("a").alias("a"), F.xxhash64("b").alias("b")))
    return named.join(comps, "node").select("key", F.col("comp").cast("string").alias("comp"))


def judge(pages: DataFrame, rules: tuple = RULES, redirects: DataFrame | None = None) -> DataFrame:
    """page_id, host, path, rule and verdict of every page; one row per input row.

    ``redirects`` (source, target urls) adds edges. A null url, or one without ``://``, has empty
    parts, fits no rule, belongs to no component and is allowed. Repeated rows give a row each;
    an empty table gives none; null html has no links. Targets outside the table count with
    the rule that fits them. Columns besides ``page_id``, ``url`` and ``html`` are ignored.
    """
    known = rule_columns(parts(pages.select("page_id", "url", "html"), "url"), rules)
    edges = alias_edges(known)
    if redirects is not None:
        a = parts(redirects.select(F.col("source"), F.col("target")), "source").select(F.col("key").alias("a"), "target")
        edges = edges.unionByName(parts(a, "target").select("a", F.col("key").alias("b"), "host", "path"))
    edges = stage(edges.where(F.col("a").isNotNull() & F.col("b").isNotNull()).distinct(), "aliases")
    comps = stage(_key_components(edges), "same")
    outside = rule_columns(edges.select(F.col("b").alias("key"), "host", "path"), rules)
    marks = known.select("key", "decision").unionByName(outside.select("key", "decision")).where(F.col("key").isNotNull() & F.col("decision").isNotNull())
    marks = marks.groupBy("key").agg(F.max(F.col("decision") == "allow").alias("allowed"), F.max(F.col("decision") == "block").alias("blocked"))
    named = marks.join(comps, "key", "left").withColumn("comp", F.coalesce("comp", "key"))
    spread = named.groupBy("comp").agg((F.max("blocked") & ~F.max("allowed")).alias("spread")).where("spread")
    # only pages without a rule ask their component
    open_keys = known.where(F.col("rule").isNull() & F.col("key").isNotNull()).select("key").distinct()
    open_comps = open_keys.join(comps, "key", "left").withColumn("comp", F.coalesce("comp", "key"))
    blocked = open_comps.join(spread, "comp").select("key", "spread")
    out = known.drop("html").join(blocked, "key", "left")
    verdict = F.coalesce("decision", F.when(F.col("spread"), F.lit("block")), F.lit("allow"))
    return out.select("page_id", "host", "path", "rule", verdict.alias("verdict"))


def oracle(rules: tuple = RULES, table: str = "pages") -> str:
    """The same in DuckDB SQL; components by transitive closure. Of entities it decodes the ampersand and the quotes."""
    q = lambda s: s.replace("'", "''")

    def case(host: str, path: str, column: int) -> str:
        ordered = sorted(rules, key=lambda r: -len(r[1] + r[2]))
        arms = " ".join(f"when ({host} = '{h}' or ends_with({host}, '.{h}')) and starts_with({path}, '{p}') then '{h + p if column == 0 else d}'" for d, h, p in ordered)
        return f"case {arms} end"

    def split(url: str) -> str:
        rest = f"(case when instr({url}, '://') > 0 then substr({url}, instr({url}, '://') + 3) end)"
        host = f"coalesce(translate(regexp_extract({rest}, '^[^/?#]*', 0), '{_UPPER}', '{_LOWER}'), '')"
        path = f"coalesce(regexp_extract({rest}, '^[^/?#]*([^?#]*)', 1), '')"
        query = f"coalesce(regexp_extract({rest}, '^[^?#]*(\\?[^#]*)', 1), '')"
        return f"{host} as host, {path} as path, case when {host} <> '' then {host} || regexp_replace({path}, '/+$', '') || {query} end as key"

    def attribute(name: str) -> str:
        pattern = q(rf"""(?is)[\s"'/]{name}\s*=\s*(?:"([^"]*)"|'([^']*)'|([^\s>"']+))""")
        value = " || ".join(f"coalesce(regexp_extract(tag, '{pattern}', {k}), '')" for k in (1, 2, 3))
        for entity, sign in (("&quot;", '"'), ("&#39;", "''"), ("&#38;", "&"), ("&amp;", "&")):
            value = f"replace({value}, '{entity}', '{sign}')"
        return f"trim({value}, e' \\t\\n\\r\\f')"

    code = q(r"(?is)<!--.*?-->|<script\b.*?</script\s*>|<style\b.*?</style\s*>")
    tag = q(r"""(?is)<(?:link|meta)[\s/](?:=\s*"[^"]*"|=\s*'[^']*'|[^>])*>""")
    refresh = q(r"""(?i)^\s*[0-9.]+\s*[;,]\s*(?:url\s*=\s*)?["']?([^"']*)""")
    named = f"coalesce(nullif({attribute('property')}, ''), {attribute('name')})"
    target = f"""case when regexp_matches(tag, '(?i)^<link') then case when list_contains(string_split_regex(lower({attribute('rel')}), '\\s+'), 'canonical') then {attribute('href')} end
        when lower({attribute('http-equiv')}) = 'refresh' then trim(regexp_extract({attribute('content')}, '{refresh}', 1)) when lower({named}) = 'og:url' then {attribute('content')} end"""
    own = "case when starts_with(w, '/') then w else coalesce(nullif(regexp_extract(p, '^.*/', 0), ''), '/') || w end"
    steps = "list_transform(string_split(substr(o, 2), '/'), lambda s: [s])"
    walked = f"list_reduce(list_prepend(cast([] as varchar[]), {steps}), lambda x, y: case when y[1] = '..' then x[1:len(x) - 1] when y[1] = '.' then x else list_concat(x, y) end)"
    return f"""
    with recursive u as (select page_id, url, html, {split('url')} from {table}),
    p as (select *, {case('host', 'path', 0)} as rule, {case('host', 'path', 1)} as decision from u),
    t as (select key as a, url, unnest(regexp_extract_all(regexp_replace(coalesce(html, ''), '{code}', '', 'g'), '{tag}')) as tag from p where key is not null),
    g as (select a, regexp_extract(url, '^[^:]*:', 0) as scheme, regexp_extract(url, '^[^:]*://([^/?#]*)', 1) as h, regexp_extract(url, '^[^:]*://[^/?#]*([^?#]*)', 1) as p, {target} as target from t),
    d as (select *, regexp_extract(target, '^[^?#]*', 0) as w, regexp_extract(target, '[?#].*$', 0) as rest from g where target <> ''),
    z as (select *, {own} as o from d),
    f as (select a, case when starts_with(target, '#') then null when starts_with(target, '//') then scheme || target when regexp_matches(target, '^[A-Za-z][A-Za-z0-9+.-]*://') then target
          when regexp_matches(target, '^[A-Za-z][A-Za-z0-9+.-]*:') then null when starts_with(target, '?') then scheme || '//' || h || p || target
          else scheme || '//' || h || '/' || array_to_string({walked}, '/') || (case when regexp_matches(o, '/[.][.]?$') then '/' else '' end) || rest end as target from z),
    e as (select distinct a, key as b, host, path from (select a, {split('target')} from f where target is not null) where a is not null and key is not null),
    s as (select a, b from e union select b, a from e),
    r as (select a, a as b from s union select r.a, s.b from r join s on r.b = s.a),
    c as (select a as node, min(b) as comp from r group by a),
    m as (select key, decision from p union all select b, {case('host', 'path', 1)} from e),
    k as (select coalesce(c.comp, m.key) as comp, bool_or(decision = 'allow') as allowed, bool_or(decision = 'block') as blocked
          from m left join c on c.node = m.key where m.key is not null and decision is not null group by 1)
    select p.page_id, p.host, p.path, p.rule, coalesce(p.decision, case when k.blocked and not k.allowed then 'block' end, 'allow') as verdict
    from p left join c on c.node = p.key left join k on k.comp = coalesce(c.comp, p.key)
    """


#: Forms of alias tags; {n} is a number that several pages share.
PLANTED = (
    '<link rel="canonical" href="https://example.com/en/p{n}">',
    "<LINK href='//www.example.com/en/p{n}' rel='nofollow Canonical'>",
    '<meta http-equiv="refresh" content="0; url=https://site{n}.net/es/start">',
    '<meta property="og:url" content="?a={n}&amp;b=2">',
    '<link title="a > b" rel=canonical href=../q{n}/./x>',
    '<!-- <link rel="canonical" href="https://example.com/en/not"> --><link rel="canonical" href="page{n}.html#top">',
    '<link rel="stylesheet" href="https://example.com/en/style"><meta name="og:url" content="/p{n}/">',
)


def planted(pages: DataFrame, share: int = 40) -> DataFrame:
    """The pages with an alias tag each, of changing form, under hosts without a rule, so that propagation decides."""
    n, k = F.pmod(F.col("page_id"), F.lit(share)).cast("string"), F.pmod(F.col("page_id"), F.lit(len(PLANTED)))
    tag = F.lit("")
    for i, form in enumerate(PLANTED):
        tag = F.when(k == i, F.replace(F.lit(form), F.lit("{n}"), n)).otherwise(tag)
    url = F.concat(F.lit("http://h"), n, F.lit(".org/d/"), k.cast("string"), F.lit("/i.html"))
    return pages.select("page_id", url.alias("url"), F.concat(F.lit("<head>"), tag, F.lit("</head>"), F.coalesce("html", F.lit(""))).alias("html"))


def planted_oracle(share: int = 40) -> str:
    q = lambda s: s.replace("'", "''")
    n, k = f"cast(page_id % {share} as varchar)", f"page_id % {len(PLANTED)}"
    arms = " ".join(f"when {i} then replace('{q(form)}', '{{n}}', {n})" for i, form in enumerate(PLANTED))
    table = f"(select page_id, 'http://h' || {n} || '.org/d/' || cast({k} as varchar) || '/i.html' as url, '<head>' || (case {k} {arms} end) || '</head>' || coalesce(html, '') as html from pages)"
    return oracle(table=table)
