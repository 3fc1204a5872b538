"""Preference formatting of chat conversations, in DataFrame functions only.

A pair has a chosen and a rejected conversation. The longest common prefix of
their turns is rendered once as the prompt; what follows is rendered per side as
a completion, with a mask over its turns that is 1 where the assistant speaks.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame
from pyspark.sql import functions as F


def _render(turns: Column) -> Column:
    return F.concat_ws("", F.transform(turns, _turn))


def _turn(t: Column) -> Column:
    return F.concat(F.lit("<|"), t["role"], F.lit("|>\n"), t["text"], F.lit("<|end|>\n"))


def _mask(turns: Column) -> Column:
    """Per turn the rendered length in characters and whether it is learnt, as in '17:0,40:1'."""
    return F.concat_ws(",", F.transform(turns, lambda t: F.concat(F.length(_turn(t)).cast("string"), F.lit(":"), F.when(t["role"] == "assistant", F.lit("1")).otherwise(F.lit("0")))))


def clean_turns(turns: DataFrame, id_col: str, turn_col: str = "turn", role_col: str = "role", text_col: str = "text") -> DataFrame:
    """(id, turn, role, text) without nulls: rows without id or turn go, a null role is 'unknown', null text is empty; the template's opening mark is spaced out in texts and roles."""
    safe = lambda c, d: F.replace(F.coalesce(F.col(c).cast("string"), F.lit(d)), F.lit("<|"), F.lit("< |"))
    return turns.where(F.col(id_col).isNotNull() & F.col(turn_col).isNotNull()).select(F.col(id_col).alias("id"), F.col(turn_col).cast("long").alias("turn"), safe(role_col, "unknown").alias("role"), safe(text_col, "").alias("text"))


def format_preferences(chosen: DataFrame, rejected: DataFrame, id_col: str = "id") -> DataFrame:
    """Per pair with both sides: (id, n_prompt_turns, prompt, chosen, rejected, chosen_mask, rejected_mask).

    Both inputs are (id, turn, role, text) as clean_turns gives them. Turns are in
    order of turn, role and text; a turn that is repeated exactly counts once, and
    several different ones of the same number stand one after the other. Prefixes
    compare role and text by position. Equal conversations are all prompt, with
    empty completions. One shuffle, by id; a row holds a pair's two conversations.
    """
    both = chosen.select("id", F.lit(True).alias("good"), "turn", "role", "text").unionByName(rejected.select("id", F.lit(False).alias("good"), "turn", "role", "text"))
    turn = F.struct("turn", "role", "text")
    side = lambda good: F.sort_array(F.collect_set(F.when(F.col("good") == good, turn)))
    return format_pairs(both.groupBy("id").agg(side(True).alias("c"), side(False).alias("r")).where("size(c) > 0 and size(r) > 0"), id_col)


def format_pairs(pairs: DataFrame, id_col: str = "id") -> DataFrame:
    """The same for pairs whose conversations are already arrays of turns in order: (id, c, r). No shuffle."""
    m = F.least(F.size("c"), F.size("r"))
    same = F.zip_with(F.slice("c", 1, m), F.slice("r", 1, m), lambda x, y: (x["role"] == y["role"]) & (x["text"] == y["text"]))
    at = F.array_position(same, False)
    n = F.when(at > 0, at - 1).otherwise(m.cast("long"))
    pairs = pairs.select("id", "c", "r", n.alias("n"))
    rest = lambda s: F.slice(s, F.col("n").cast("int") + 1, F.size(s))
    return pairs.select(
        F.col("id").alias(id_col),
        F.col("n").alias("n_prompt_turns"),
        _render(F.slice("c", F.lit(1), F.col("n").cast("int"))).alias("prompt"),
        _render(rest("c")).alias("chosen"),
        _render(rest("r")).alias("rejected"),
        _mask(rest("c")).alias("chosen_mask"),
        _mask(rest("r")).alias("rejected_mask"),
    )


def swapped_endings(turns: DataFrame) -> tuple[DataFrame, DataFrame]:
    """Preference pairs out of plain conversations: each is chosen, and rejected is the same with the last turn of its partner, the conversation whose id differs in the last bit. Conversations without a partner have no pair."""
    last = turns.groupBy("id").agg(F.max("turn").alias("last"))
    known = turns.join(last, "id")
    endings = known.where("turn = last").select(F.col("id").bitwiseXOR(F.lit(1)).alias("id"), "role", "text")
    partner = endings.select("id").distinct()
    chosen = known.join(partner, "id", "left_semi")
    tails = endings.join(last, "id").select("id", F.col("last").alias("turn"), "role", "text")
    rejected = chosen.where("turn < last").select("id", "turn", "role", "text").unionByName(tails)
    return chosen.select("id", "turn", "role", "text"), rejected


def swapped_pairs(turns: DataFrame) -> DataFrame:
    """What swapped_endings makes, as arrays for format_pairs: (id, c, r). One scan; conversations are put together once and meet their partner's last turn by id."""
    convs = turns.groupBy("id").agg(F.sort_array(F.collect_set(F.struct("turn", "role", "text"))).alias("c"))
    convs = convs.withColumn("last", F.element_at("c", -1)["turn"])
    tails = convs.select(F.col("id").bitwiseXOR(F.lit(1)).alias("id"), F.filter("c", lambda t: t["turn"] == F.col("last")).alias("tail"))
    moved = F.transform("tail", lambda t: F.struct(F.col("last").alias("turn"), t["role"].alias("role"), t["text"].alias("text")))
    r = F.sort_array(F.array_distinct(F.concat(F.filter("c", lambda t: t["turn"] < F.col("last")), moved)))
    return convs.join(tails, "id").select("id", "c", r.alias("r"))


PREFERENCES_SQL = """
WITH t AS (SELECT DISTINCT conv_id AS id, CAST(turn AS BIGINT) AS turn, replace(coalesce(role, 'unknown'), '<|', '< |') AS role, replace(coalesce(text, ''), '<|', '< |') AS text
           FROM conversations WHERE conv_id IS NOT NULL AND turn IS NOT NULL),
ends AS (SELECT id, max(turn) AS last FROM t GROUP BY id),
paired AS (SELECT a.id, a.last, b.id AS other, b.last AS other_last FROM ends a JOIN ends b ON b.id = xor(a.id, 1)),
c AS (SELECT t.id, turn, role, text FROM t JOIN paired USING (id)),
r AS (SELECT t.id, turn, role, text FROM t JOIN paired USING (id) WHERE turn < last
      UNION SELECT p.id, p.last, t.role, t.text FROM paired p JOIN t ON t.id = p.other AND t.turn = p.other_last),
cn AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY turn, role, text) AS k FROM c),
rn AS (SELECT *, row_number() OVER (PARTITION BY id ORDER BY turn, role, text) AS k FROM r),
n AS (SELECT p.id, coalesce((SELECT min(j.k) FROM (SELECT coalesce(x.k, y.k) AS k, coalesce(x.id, y.id) AS id, x.role = y.role AND x.text = y.text AS same FROM cn x FULL JOIN rn y ON x.id = y.id AND x.k = y.k) j WHERE j.id = p.id AND j.same IS NOT TRUE) - 1,
                            (SELECT count(*) FROM cn WHERE cn.id = p.id)) AS n FROM paired p),
cr AS (SELECT cn.*, n.n, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) AS s FROM cn JOIN n USING (id)),
rr AS (SELECT rn.*, n.n, '<|' || role || '|>' || chr(10) || text || '<|end|>' || chr(10) AS s FROM rn JOIN n USING (id)),
cs AS (SELECT id, coalesce(string_agg(s, '' ORDER BY k) FILTER (k <= n), '') AS prompt, coalesce(string_agg(s, '' ORDER BY k) FILTER (k > n), '') AS chosen,
              coalesce(string_agg(length(s) || CASE WHEN role = 'assistant' THEN ':1' ELSE ':0' END, ',' ORDER BY k) FILTER (k > n), '') AS chosen_mask FROM cr GROUP BY id),
rs AS (SELECT id, coalesce(string_agg(s, '' ORDER BY k) FILTER (k > n), '') AS rejected,
              coalesce(string_agg(length(s) || CASE WHEN role = 'assistant' THEN ':1' ELSE ':0' END, ',' ORDER BY k) FILTER (k > n), '') AS rejected_mask FROM rr GROUP BY id)
SELECT n.id AS conv_id, CAST(n.n AS BIGINT) AS n_prompt_turns, prompt, chosen, rejected, chosen_mask, rejected_mask FROM n JOIN cs USING (id) JOIN rs USING (id)
"""
