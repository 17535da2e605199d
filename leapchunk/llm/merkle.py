"""Operator 1: document fingerprints, Merkle trees over sentences, paragraphs and sections.

A text is cut at line ends into paragraphs, and these at sentence ends into leaves (further at 96 code points).
A paragraph's node is the digest of its text; it closes its section if the digest begins with 0 or 1, so that a section is eight
paragraphs on average and an inserted paragraph moves no other section's bounds. A section's node is the digest of what stands below
it, the root the digest of the sections' nodes. Roots are equal just when texts are.

Two trees are compared from the root down: equal sections count whole, differing ones are opened; of their paragraphs equal ones
count whole, differing ones are opened; of their leaves equal ones count. Likeness is the number of leaves found equal over the number of
distinct ones looked at, 1 if the roots are equal. ``branch_diff`` tells by the same descent which paragraphs went and came.

A node is a string: its digest and then its children, so that a fingerprint is the tree, parted by ``;`` ``:`` ``,`` and ``.``.

Only DataFrame functions are used. Null counts as an empty text: one empty paragraph and no leaf. Texts are
taken whole. Repeated rows each get their fingerprint; in the order of documents, null ids come first and equal ids stand by their texts' digests.
An empty table gives an empty result. Only the two named columns are read.
"""

from __future__ import annotations

from itertools import groupby

from pyspark.sql import Column, DataFrame, Window
from pyspark.sql import functions as F

#: A sentence with its end marks, at most 96 code points before them; or end marks alone.
LEAF = "[^.!?]{1,96}[.!?]*|[.!?]+"
LEAF_DIGITS = 12
DIGITS = 32
#: Documents of a block, within which the next document is found, and the most blocks (their bounds come to the driver).
BLOCK_ROWS, MOST_BLOCKS = 2000, 16_384


def paragraph_nodes(text: Column) -> Column:
    leaves = lambda p: F.transform(F.regexp_extract_all(p, F.lit(LEAF), F.lit(0)), lambda s: F.substring(F.md5(s), 1, LEAF_DIGITS))
    return F.transform(F.split(text, "\n"), lambda p: F.array_join(F.concat(F.array(F.md5(p)), leaves(p)), "."))


def section_ends(paragraphs: Column) -> Column:
    """Places (from 0) of the last paragraph of each section."""
    last = F.size(paragraphs) - 1
    return F.filter(F.sequence(F.lit(0), last), lambda i: (i == last) | F.substring(F.get(paragraphs, i), 1, 1).isin("0", "1"))


def section_nodes(paragraphs: Column, ends: Column) -> Column:
    def node(end: Column, k: Column) -> Column:
        start = F.when(k == 0, 0).otherwise(F.get(ends, k - 1) + 1)
        return F.array_join(F.slice(paragraphs, start + 1, end - start + 1), ",")

    return F.transform(F.transform(ends, node), lambda b: F.concat(F.md5(b), F.lit(":"), b))


def root_of(sections: Column) -> Column:
    return F.sha2(F.array_join(F.transform(sections, lambda s: F.substring(s, 1, DIGITS)), ""), 256)


def paragraphs_of(sections: Column) -> Column:
    return F.flatten(F.transform(sections, lambda s: F.split(F.substring(s, DIGITS + 2, 1 << 30), ",")))


def leaves_of(paragraphs: Column) -> Column:
    return F.flatten(F.transform(paragraphs, lambda p: F.slice(F.split(p, "[.]"), F.lit(2), F.greatest(F.size(F.split(p, "[.]")) - 1, F.lit(0)))))


def leaves_below(nodes: Column) -> Column:
    """Number of leaves below nodes: each has a dot before it."""
    joined = F.array_join(nodes, "")
    return F.length(joined) - F.length(F.translate(joined, ".", ""))


def with_tree(docs: DataFrame, text_col: str, prefix: str) -> DataFrame:
    """Adds <prefix>sections and <prefix>root."""
    out = docs.withColumn(f"{prefix}_p", paragraph_nodes(F.coalesce(F.col(text_col), F.lit(""))))
    out = out.withColumn(f"{prefix}_e", section_ends(F.col(f"{prefix}_p")))
    out = out.withColumn(f"{prefix}sections", section_nodes(F.col(f"{prefix}_p"), F.col(f"{prefix}_e"))).drop(f"{prefix}_p", f"{prefix}_e")
    return out.withColumn(f"{prefix}root", root_of(F.col(f"{prefix}sections")))


def fingerprint(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """(id, root, sections): the tree of every document."""
    return with_tree(docs.select(id_col, F.col(text_col).alias("_text")), "_text", "").select(id_col, "root", "sections")


def with_descent(d: DataFrame, a: str, b: str, to: str) -> DataFrame:
    """Adds struct ``to``: what a descent of the trees with prefixes ``a`` and ``b`` finds: (whole: leaves below equal nodes, pa, pb: differing paragraphs)."""
    sa, sb = F.col(f"{a}sections"), F.col(f"{b}sections")
    d = d.withColumn("_s", F.struct(F.array_intersect(sa, sb).alias("both"), paragraphs_of(F.array_except(sa, sb)).alias("pa"), paragraphs_of(F.array_except(sb, sa)).alias("pb")))
    pa, pb = F.col("_s.pa"), F.col("_s.pb")
    whole = leaves_below(F.col("_s.both")) + leaves_below(F.array_intersect(pa, pb))
    return d.withColumn(to, F.struct(whole.alias("whole"), F.array_except(pa, pb).alias("pa"), F.array_except(pb, pa).alias("pb"))).drop("_s")


def with_likeness(d: DataFrame, a: str, b: str, to: str) -> DataFrame:
    """Adds ``to``, the likeness of the trees with prefixes ``a`` and ``b``."""
    d = with_descent(d, a, b, "_d").withColumn("_l", F.struct(leaves_of(F.col("_d.pa")).alias("a"), leaves_of(F.col("_d.pb")).alias("b")))
    whole = F.col("_d.whole")
    share = F.try_divide(whole + F.size(F.array_intersect("_l.a", "_l.b")), whole + F.size(F.array_union("_l.a", "_l.b")))
    return d.withColumn(to, F.when(F.col(f"{a}root") == F.col(f"{b}root"), 1.0).otherwise(F.coalesce(share, F.lit(0.0))).cast("double")).drop("_d", "_l")


def branch_diff(a: DataFrame, b: DataFrame, id_col: str = "doc_id") -> DataFrame:
    """(id, removed, added) of documents in both sets of trees whose roots differ: places (from 0) of paragraphs of ``a`` that ``b`` has not, and the reverse.

    Sections with equal nodes are passed over without looking below them.
    """
    named = lambda d, p: d.select(id_col, F.col("root").alias(f"{p}root"), F.col("sections").alias(f"{p}sections"))
    d = with_descent(named(a, "a_").join(named(b, "b_"), id_col).where("a_root != b_root"), "a_", "b_", "_d")

    def places(own: str, gone: str) -> Column:
        every = paragraphs_of(F.col(own))
        return F.filter(F.transform(every, lambda p, i: F.when(F.array_contains(gone, p), i)), lambda i: i.isNotNull())

    return d.select(id_col, places("a_sections", "_d.pa").alias("removed"), places("b_sections", "_d.pb").alias("added"))


def as_text(root: Column, sections: Column) -> Column:
    return F.concat(root, F.lit(";"), F.array_join(sections, ";"))


def constant(values: list, kind: str) -> Column:
    """A literal array of any length as one node of the plan."""
    return F.split(F.lit(",".join(map(str, values))), ",").cast(f"array<{kind}>")


class Blocks:
    """Consecutive blocks of rows in the order of (id, digest): cut at quantiles of the ids, an id of many rows further by its digests.

    The bounds are at most ``MOST_BLOCKS`` numbers, whatever the table.
    """

    STEP = 128

    def __init__(self, cuts: list[int]):
        runs = [(c, len(list(g))) for c, g in groupby(cuts)]
        self.cuts = [c for c, _ in runs]
        self.parts = [n if n > 1 else 0 for _, n in runs]
        self.base = [0]
        for n in self.parts:
            self.base.append(self.base[-1] + 1 + n)
        self.split = any(self.parts)

    def of(self, key: Column, digest: Column) -> Column:
        if not self.cuts:
            return F.lit(0).cast("bigint")
        cuts, tops = constant(self.cuts, "bigint"), constant(self.cuts[self.STEP - 1 :: self.STEP] or [(1 << 63) - 1], "bigint")
        below = lambda a: F.size(F.filter(a, lambda c: c < key))
        first = below(tops) * self.STEP
        place = first + below(F.slice(cuts, first + 1, self.STEP))
        out = F.get(constant(self.base, "bigint"), place)
        if self.split:
            n = F.get(constant([*self.parts, 0], "bigint"), place)
            share = F.conv(F.substring(digest, 1, 8), 16, 10).cast("bigint") * n / float(1 << 32)
            out = out + F.when((n > 0) & (F.get(cuts, place) == key), 1 + F.floor(share)).otherwise(0)
        return out


def with_next(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text", block_rows: int = BLOCK_ROWS, most_blocks: int = MOST_BLOCKS) -> DataFrame:
    """(id, text, next_text): the text of the next document by id; after the last comes the first.

    Rows are dealt to blocks of neighbours, and each text is shuffled once, to its block. The first
    rows of a block are sent to the block before it as well, so that the last row there finds its next.
    """
    d = docs.select(F.coalesce(F.col(id_col).cast("bigint"), F.lit(-(1 << 63))).alias("_id"), F.col(id_col).alias("_given"), F.coalesce(F.col(text_col), F.lit("")).alias("_text"))
    n = d.count()
    parts = min(most_blocks, -(-n // block_rows))
    cuts = d.agg(F.percentile_approx("_id", [k / parts for k in range(1, parts)], 20 * parts)).first()[0] if parts > 1 else []
    blocks = Blocks(cuts)
    d = d.withColumn("_h", F.md5("_text")).withColumn("_block", blocks.of(F.col("_id"), F.col("_h")))
    # digests are read only where one id fills several blocks
    least = F.struct("_id", F.col("_h") if blocks.split else F.lit("").alias("_h"))
    firsts = sorted(tuple(r) for r in d.groupBy("_block").agg(F.min(least).alias("m")).select("_block", "m._id", "m._h").collect())
    if not firsts:
        return docs.select(id_col, F.col(text_col).alias("text"), F.col(text_col).alias("next_text"))
    last = firsts[-1][0]
    to = [-1] * (last + 1)
    ids, digests = [0] * len(to), [""] * len(to)
    for k, (b, i, h) in enumerate(firsts):
        to[b], ids[b], digests[b] = firsts[k - 1][0] if k else last, i, h
    at = F.col("_block").cast("int")
    ghost = F.get(constant(ids, "bigint"), at) == F.col("_id")
    if blocks.split:
        ghost = ghost & (F.get(constant(digests, "string"), at) == F.col("_h"))
    home = F.struct(F.col("_block").alias("b"), F.lit(False).alias("g"))
    also = F.struct(F.get(constant(to, "bigint"), at).alias("b"), F.lit(True).alias("g"))
    dealt = d.select("_id", "_given", "_text", "_h", F.explode(F.when(ghost, F.array(home, also)).otherwise(F.array(home))).alias("_to"))
    in_order = Window.partitionBy("_to.b").orderBy("_to.g", "_id", "_h", "_text")
    return dealt.withColumn("_next", F.lead("_text").over(in_order)).where("not _to.g").select(F.col("_given").alias(id_col), F.col("_text").alias("text"), F.col("_next").alias("next_text"))


def edited_fingerprints(docs: DataFrame, id_col: str = "doc_id", text_col: str = "text") -> DataFrame:
    """Fingerprints of each text and of its edited text (see the query's contract), with likenesses."""
    d = with_next(docs, id_col, text_col)
    half = F.floor(F.length("text") / 2).cast("int")
    edited = F.concat(F.substring("text", F.lit(1), F.length("text") - half), F.substring("next_text", F.lit(1), half))
    d = d.withColumn("edited", edited)
    for name, prefix in (("text", "t_"), ("edited", "e_"), ("next_text", "n_")):
        d = with_tree(d, name, prefix)
    d = with_likeness(with_likeness(d, "t_", "e_", "near_edited"), "t_", "n_", "near_next")
    return d.select(
        id_col,
        F.length("text").cast("bigint").alias("n_chars"),
        F.sha2(F.col("edited"), 256).alias("edited_sha256"),
        as_text(F.col("t_root"), F.col("t_sections")).alias("fingerprint"),
        as_text(F.col("e_root"), F.col("e_sections")).alias("edited_fingerprint"),
        "near_edited",
        "near_next",
    )


def _sql_paragraphs(t: str) -> str:
    return f"list_transform(string_split({t}, chr(10)), lambda p: array_to_string(list_concat([md5(p)], list_transform(regexp_extract_all(p, '{LEAF}'), lambda s: md5(s)[1:{LEAF_DIGITS}])), '.'))"


def _sql_tree(c: str) -> str:
    """CTEs that add the ends (e), sections (s) and root (r) of paragraphs p<c>."""
    return f"""list_transform(list_transform(range(1, len(e{c}) + 1), lambda k: array_to_string(p{c}[CASE WHEN k = 1 THEN 1 ELSE e{c}[k - 1] + 1 END : e{c}[k]], ',')), lambda x: md5(x) || ':' || x) AS s{c}"""


def _sql_likeness(a: str, b: str, to: str) -> str:
    """A CTE that adds the likeness of trees a and b."""
    only = lambda x, y: f"list_filter(list_distinct({x}), lambda z: NOT list_contains({y}, z))"
    dots = lambda x: f"len(array_to_string({x}, '')) - len(replace(array_to_string({x}, ''), '.', ''))"
    below = lambda x: f"flatten(list_transform({x}, lambda z: string_split(z[{DIGITS + 2}:], ',')))"
    leaves = lambda x: f"flatten(list_transform({x}, lambda z: (string_split(z, '.'))[2:]))"
    return f"""
{to}1 AS (SELECT *, list_distinct(list_intersect(s{a}, s{b})) AS sc, {below(only(f"s{a}", f"s{b}"))} AS qa, {below(only(f"s{b}", f"s{a}"))} AS qb FROM PREVIOUS),
{to}2 AS (SELECT *, {dots("sc")} + {dots("list_distinct(list_intersect(qa, qb))")} AS w, list_distinct({leaves(only("qa", "qb"))}) AS la, list_distinct({leaves(only("qb", "qa"))}) AS lb FROM {to}1),
{to}3 AS (SELECT * EXCLUDE (sc, qa, qb, w, la, lb), CASE WHEN r{a} = r{b} THEN 1.0::DOUBLE ELSE coalesce((w + len(list_intersect(la, lb))) / nullif(w + len(list_distinct(list_concat(la, lb))), 0)::DOUBLE, 0.0::DOUBLE) END AS {to} FROM {to}2)"""


_ENDS = ", ".join(f"list_filter(range(1, len(p{c}) + 1), lambda i: i = len(p{c}) OR p{c}[i][1:1] IN ('0', '1')) AS e{c}" for c in "ten")
_ROOTS = ", ".join(f"sha256(array_to_string(list_transform(s{c}, lambda x: x[1:{DIGITS}]), '')) AS r{c}" for c in "ten")
ORACLE_SQL = f"""
WITH d AS (SELECT doc_id, coalesce(text, '') AS t,
                  coalesce(lead(coalesce(text, '')) OVER w, first_value(coalesce(text, '')) OVER w) AS nx
           FROM documents WINDOW w AS (ORDER BY doc_id NULLS FIRST, md5(coalesce(text, '')), coalesce(text, '') ROWS BETWEEN UNBOUNDED PRECEDING AND UNBOUNDED FOLLOWING)),
e AS (SELECT *, substr(t, 1, CAST(length(t) - length(t) // 2 AS BIGINT)) || substr(nx, 1, CAST(length(t) // 2 AS BIGINT)) AS ed FROM d),
p AS (SELECT doc_id, length(t) AS n_chars, sha256(ed) AS edited_sha256, {_sql_paragraphs("t")} AS pt, {_sql_paragraphs("ed")} AS pe, {_sql_paragraphs("nx")} AS pn FROM e),
x AS (SELECT *, {_ENDS} FROM p),
s AS (SELECT doc_id, n_chars, edited_sha256, {", ".join(_sql_tree(c) for c in "ten")} FROM x),
r AS (SELECT *, {_ROOTS} FROM s),{_sql_likeness("t", "e", "near_edited").replace("PREVIOUS", "r")},{_sql_likeness("t", "n", "near_next").replace("PREVIOUS", "near_edited3")}
SELECT doc_id, n_chars, edited_sha256, rt || ';' || array_to_string(st, ';') AS fingerprint, re || ';' || array_to_string(se, ';') AS edited_fingerprint, near_edited, near_next
FROM near_next3
"""
