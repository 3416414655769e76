"""Markup text to events and nodes.

``events`` and ``nodes(mode='strict')`` are native: one regular expression cuts a document into pieces, levels are running
sums, the end of an element is the next tag of its level, and its parent is the last element opened on the level above.
``nodes(mode='lenient')`` repairs ill-formed markup as it reads: a close tag pops up to its nearest open namesake and is
ignored without one; what stays open ends with the document; an opening tag never closes another. It needs a stack, so a
map over Arrow batches does it, a document at a time. Both take time in proportion to a document's length.

Comments, doctype and processing instructions are dropped, CDATA is text as it stands, and with ``html=True`` script and
style are elements without content. Self-closing and (``html=True``) void tags open and close at once; names are lower-cased
only for HTML. A ``<`` that begins no tag is text.
"""

from __future__ import annotations

import html as entities
import re
from collections.abc import Iterator

import pyarrow as pa
from pyspark.sql import DataFrame
from pyspark.sql import functions as F

from pathsieve.scratch import Scratch
from pathsieve.session import ship

NODE_SCHEMA = "doc_id long, pre int, fin int, level int, parent int, tag string, attrs map<string,string>, text string, label_path string"
# Fixed patterns and word lists. Quantifiers don't give back what they took, so an unclosed quote costs no second look.
TAG = r"""</?[A-Za-z_:][^<>"']*+(?:"[^"]*+"[^<>"']*+|'[^']*+'[^<>"']*+)*+>"""
RAW = r"(?i:<(script|style)\b[^>]*+>.*?(?:</\1\s*>|{end}))"
VOID = ("area", "base", "br", "col", "embed", "hr", "img", "input", "link", "meta", "source", "track", "wbr")
ATTR = r"""([A-Za-z_:][\w:.\-]*)\s*(?:=\s*(?:"([^"]*)"|'([^']*)'|([^\s"'>/]+)))?"""


def pieces(html: bool, end: str) -> str:
    """The pattern of one piece of a document; ``end`` is how the dialect writes the end of the text."""
    raw = RAW.replace("{end}", end) + "|" if html else ""
    return rf"(?s)<!--.*?(?:-->|{end})|<!\[CDATA\[.*?(?:\]\]>|{end})|<\?.*?(?:\?>|{end})|<![A-Za-z][^>]*+(?:>|{end})|{raw}{TAG}|[^<]++|<"


def events(docs: DataFrame, html: bool = False) -> DataFrame:
    """doc_id, pos, kind ('open', 'close', 'text'), tag, level, text: the event sequence of every document.

    ``docs`` has doc_id and body. Text has its character references decoded, an open event has its tag as text. Text of
    white space alone gives no event; a self-closing tag gives an open and a close.
    """
    void = " OR ".join(f"name = '{v}'" for v in VOID + ("script", "style")) if html else "false"
    name = "lower(name0)" if html else "name0"
    body = F.coalesce(F.col("body").cast("string"), F.lit(""))
    tokens = docs.select("doc_id", F.posexplode(F.regexp_extract_all(body, F.lit(pieces(html, r"\z")), F.lit(0))).alias("at", "token"))
    tokens = tokens.where(r"NOT token RLIKE '^<([!?][^\\[]|[!?]$)'")
    named = tokens.selectExpr("*", r"regexp_extract(token, '^</?([^\\s/>]+)', 1) AS name0", "token RLIKE '^</?[A-Za-z_:]' AS tagged").selectExpr("*", f"{name} AS name")
    kinds = named.selectExpr(
        "doc_id", "at", "name", "token",
        f"CASE WHEN NOT tagged THEN array('text') WHEN token LIKE '</%' AND NOT ({void}) THEN array('close') WHEN token LIKE '</%' THEN array() "
        f"WHEN token LIKE '%/>' OR {void} THEN array('open', 'close') ELSE array('open') END AS kinds")
    said = F.when(F.col("token").startswith("<![CDATA["), F.regexp_replace("token", r"^<!\[CDATA\[|\]\]>$", "")).otherwise(_decoded(F.col("token")))
    each = kinds.select("doc_id", "at", "name", F.when(F.array_contains("kinds", "text"), said).otherwise(F.col("token")).alias("token"), F.posexplode("kinds").alias("part", "kind"))
    each = each.where(r"kind <> 'text' OR token RLIKE '\\S'")
    run = "OVER (PARTITION BY doc_id ORDER BY at, part ROWS UNBOUNDED PRECEDING)"
    return each.selectExpr(
        "doc_id", "CAST(row_number() OVER (PARTITION BY doc_id ORDER BY at, part) - 1 AS INT) AS pos", "kind",
        "CASE WHEN kind = 'text' THEN '' ELSE name END AS tag",
        f"CAST(sum(CASE kind WHEN 'open' THEN 1 WHEN 'close' THEN -1 ELSE 0 END) {run} + CASE kind WHEN 'close' THEN 1 ELSE 0 END AS INT) AS level",
        "CASE WHEN kind <> 'close' THEN token END AS text")


def _strict(docs: DataFrame, html: bool) -> DataFrame:
    """Running windows by document (and level), and joins by document and element: no element's ancestors are gathered."""
    scratch = Scratch(docs.sparkSession, "strict")
    running = "OVER (PARTITION BY doc_id ORDER BY pos ROWS UNBOUNDED PRECEDING)"
    ev = scratch.keep(events(docs, html).selectExpr("*", f"CAST(sum(CASE kind WHEN 'open' THEN 1 ELSE 0 END) {running} AS INT) AS opened"))
    tags = ev.where("kind <> 'text'").selectExpr(
        "*", "coalesce(lead(opened - IF(kind = 'open', 1, 0)) OVER (PARTITION BY doc_id, level ORDER BY pos), max(opened) OVER (PARTITION BY doc_id)) AS fin")
    opens = tags.where("kind = 'open'").selectExpr("doc_id", "pos", "kind", "opened - 1 AS pre", "fin", "level", "tag", "text")
    # An element is looked for on its level by what lies directly in it: elements of the next level, and text.
    there = opens.selectExpr("doc_id", "pos", "level AS at_level", "pre AS found")
    asked = opens.withColumn("at_level", F.col("level") - 1).unionByName(
        ev.where("kind = 'text'").selectExpr("doc_id", "pos", "kind", "level", "tag", "text", "level AS at_level"), allowMissingColumns=True)
    over = "OVER (PARTITION BY doc_id, at_level ORDER BY pos ROWS UNBOUNDED PRECEDING)"
    placed = there.unionByName(asked, allowMissingColumns=True).selectExpr("*", f"coalesce(last(found, true) {over}, -1) AS parent").where("kind IS NOT NULL")
    placed = scratch.keep(placed.drop("found", "at_level"))
    own = placed.where("kind = 'text'").groupBy("doc_id", F.col("parent").alias("pre")).agg(
        F.expr("trim(array_join(transform(array_sort(collect_list(struct(pos, text))), x -> x.text), ''))").alias("own"))
    rows = placed.where("kind = 'open'").join(own, ["doc_id", "pre"], "left").join(_label_paths(placed.where("kind = 'open'"), scratch), ["doc_id", "pre"])
    return rows.select("doc_id", "pre", "fin", "level", "parent", "tag", _attributes("text").alias("attrs"), F.col("own").alias("text"), "label_path")


def _label_paths(elements: DataFrame, scratch: Scratch) -> DataFrame:
    """doc_id, pre, label_path of elements (doc_id, pre, parent, tag, level): names double their reach upwards in each round."""
    deepest = elements.agg(F.max("level")).first()[0] or 0
    now = elements.select("doc_id", "pre", F.col("parent").alias("up"), F.concat(F.lit("/"), "tag").alias("label_path"))
    done, reach = now.where("up < 0"), 1
    while reach < deepest:
        above = scratch.keep(now)
        to = above.select("doc_id", F.col("pre").alias("up"), F.col("up").alias("next"), F.col("label_path").alias("head"))
        now = above.where("up >= 0").join(to, ["doc_id", "up"]).select("doc_id", "pre", F.col("next").alias("up"), F.concat("head", "label_path").alias("label_path"))
        # Finished ones are kept as targets of the next round but move no further.
        done = done.unionByName(now.where("up < 0"))
        now = now.unionByName(above.where("up < 0"))
        reach *= 2
    return done.select("doc_id", "pre", "label_path")


def _attributes(raw: str) -> F.Column:
    body = F.regexp_replace(F.col(raw), r"^<\s*[^\s/>]+|/?>$", "")
    names = F.regexp_extract_all(body, F.lit(ATTR), F.lit(1))
    value = lambda k: F.regexp_extract_all(body, F.lit(ATTR), F.lit(k))
    values = F.zip_with(F.zip_with(value(2), value(3), lambda a, b: F.concat(a, b)), value(4), lambda a, b: _decoded(F.concat(a, b)))
    return F.when(F.size(names) > 0, F.map_from_arrays(names, values))


def _decoded(col: F.Column) -> F.Column:
    for name, char in (("lt", "<"), ("gt", ">"), ("quot", '"'), ("apos", "'"), ("amp", "&")):
        col = F.replace(col, F.lit(f"&{name};"), F.lit(char))
    return col


_PIECES = {html: re.compile(pieces(html, r"\Z")) for html in (False, True)}
_ATTRS, _NAME = re.compile(ATTR), re.compile(r"</?([^\s/>]+)")


def repair(body: str | None, html: bool = True) -> list[dict]:
    """The nodes of one ill-formed document."""
    nodes: list[dict] = []
    stack: list[int] = []

    def say(text: str) -> None:
        if stack and text.strip():
            nodes[stack[-1]]["said"].append(text)

    def close(at: int) -> None:
        for i in stack[at:]:
            nodes[i]["fin"] = len(nodes)
        del stack[at:]

    for m in _PIECES[html].finditer(body or ""):
        piece = m[0]
        if not piece.startswith("<") or piece == "<":
            say(entities.unescape(piece))
            continue
        if piece.startswith("<![CDATA["):
            say(piece[9:].removesuffix("]]>"))
            continue
        if piece[1] in "!?":
            continue
        name = _NAME.match(piece)[1]
        name = name.lower() if html else name
        if piece[1] == "/":
            at = next((k for k in range(len(stack) - 1, -1, -1) if nodes[stack[k]]["tag"] == name), None)
            if at is not None:
                close(at)
            continue
        parent = stack[-1] if stack else -1
        tag = piece[: piece.index(">") + 1] if html and name in ("script", "style") else piece
        attrs = {a[0]: entities.unescape(a[1] or a[2] or a[3]) for a in _ATTRS.findall(tag[1:-1].rstrip("/"), len(name))}
        nodes.append({
            "pre": len(nodes), "fin": 0, "level": len(stack) + 1, "parent": parent, "tag": name, "attrs": attrs or None, "said": [],
            "label_path": (nodes[parent]["label_path"] if stack else "") + "/" + name})
        stack.append(len(nodes) - 1)
        if tag.endswith("/>") or html and name in (*VOID, "script", "style"):
            close(len(stack) - 1)
    close(0)
    for n in nodes:
        said = "".join(n.pop("said")).strip()
        n["text"] = said or None
    return nodes


def _lenient(docs: DataFrame, html: bool) -> DataFrame:
    kinds = {"pre": pa.int32(), "fin": pa.int32(), "level": pa.int32(), "parent": pa.int32(), "tag": pa.string(), "attrs": pa.map_(pa.string(), pa.string()), "text": pa.string(), "label_path": pa.string()}

    def run(batches: Iterator[pa.RecordBatch]) -> Iterator[pa.RecordBatch]:
        for batch in batches:
            for doc_id, body in zip(batch.column(0).to_pylist(), batch.column(1).to_pylist()):
                nodes = repair(body, html)
                if nodes:
                    cols = [pa.array([n[k] if k != "attrs" or not n[k] else list(n[k].items()) for n in nodes], kind) for k, kind in kinds.items()]
                    yield pa.RecordBatch.from_arrays([pa.array([doc_id] * len(nodes), pa.int64()), *cols], ["doc_id", *kinds])

    ship(docs.sparkSession)
    return docs.select(F.col("doc_id").cast("long"), F.col("body").cast("string")).mapInArrow(run, NODE_SCHEMA)


def nodes(docs: DataFrame, mode: str = "strict", html: bool = False) -> DataFrame:
    """Node rows of marked-up documents (doc_id, body)."""
    if mode not in ("strict", "lenient"):
        raise ValueError(mode)
    return _strict(docs, html) if mode == "strict" else _lenient(docs, html)


def ill_formed(docs: DataFrame, html: bool = False) -> DataFrame:
    """doc_id of documents that strict reading would misread: unbalanced or crossing tags (for a quarantine table)."""
    ev = events(docs, html).where("kind <> 'text'")
    checked = ev.selectExpr(
        "doc_id", "kind", "tag", "level", "lead(kind) OVER (PARTITION BY doc_id, level ORDER BY pos) AS next_kind",
        "lead(tag) OVER (PARTITION BY doc_id, level ORDER BY pos) AS next_tag")
    bad = checked.where("level < 1 OR (kind = 'open' AND (next_kind IS NULL OR next_kind <> 'close' OR next_tag <> tag))")
    return bad.select("doc_id").distinct()


def page_tree(spark, sf_dir: str) -> DataFrame:
    """The pages as trees, repaired."""
    return nodes(ship(spark).read.parquet(f"{sf_dir}/pages.parquet").selectExpr("page_id AS doc_id", "html AS body"), "lenient", html=True)


def to_markup(nodes: DataFrame) -> DataFrame:
    """doc_id, body: documents written out as markup from their nodes (the inverse of strict reading; one row per document)."""
    esc = lambda c: F.replace(F.replace(F.replace(c, F.lit("&"), F.lit("&amp;")), F.lit("<"), F.lit("&lt;")), F.lit(">"), F.lit("&gt;"))
    attrs = F.expr("coalesce(array_join(transform(map_entries(attrs), e -> concat(' ', e.key, '=\"', replace(e.value, '\"', '&quot;'), '\"')), ''), '')")
    opening = F.concat(F.lit("<"), "tag", attrs, F.lit(">"), esc(F.coalesce("text", F.lit(""))))
    parts = nodes.select("doc_id", F.explode(F.array(
        F.struct(F.col("pre").alias("at"), F.lit(1).alias("kind"), (-F.col("level")).alias("turn"), opening.alias("s")),
        F.struct(F.col("fin").alias("at"), F.lit(0).alias("kind"), (-F.col("level")).alias("turn"), F.concat(F.lit("</"), "tag", F.lit(">")).alias("s")))).alias("p"))
    return parts.groupBy("doc_id").agg(F.expr("array_join(transform(array_sort(collect_list(p)), x -> x.s), '')").alias("body"))


def deep_text(nodes: DataFrame) -> DataFrame:
    """``nodes`` with ``text`` replaced by all text at and beneath the node, in document order."""
    said = nodes.where("text IS NOT NULL").select("doc_id", F.col("pre").alias("at"), F.col("text").alias("piece"))
    met = nodes.select("doc_id", "pre", "fin").join(said, "doc_id").where("at >= pre AND at < fin")
    whole = met.groupBy("doc_id", "pre").agg(F.expr("array_join(transform(array_sort(collect_list(struct(at, piece))), x -> x.piece), ' ')").alias("deep"))
    return nodes.join(whole, ["doc_id", "pre"], "left").withColumn("text", F.col("deep")).select(nodes.columns)
