"""Tool-call linking for chat transcripts, with DataFrame functions only.

Messages are (conv_id, turn, role, text). An assistant text may be a JSON object with `tool_calls`, a list of
{"id", "name", "arguments", "after"}; a tool text may be one with `tool_call_id` and `content`. Everything else is
prose. Calls and results are hash-joined by identifier within their conversation; entries are put in the transcript's
own order, changed only where something would come before what it depends on; arguments are held against the tool's
schema; and every entry is written as canonical JSON: sorted keys, no spaces, no null fields.
"""

from __future__ import annotations

from pyspark.sql import Column, DataFrame, SparkSession
from pyspark.sql import functions as F

from prefrank.llm.common import materialise, table

#: Of a JSON Schema: {tool: {argument: {"type", "required", "enum"}}}. Other arguments are violations.
Schemas = dict[str, dict[str, dict]]
TYPE_NAMES = {"string": "STRING", "integer": "BIGINT", "number": "BIGINT|DOUBLE|DECIMAL.*", "boolean": "BOOLEAN", "object": "OBJECT.*", "array": "ARRAY.*"}
KEY = ["conv_id", "turn", "k"]
FAR = -(1 << 62)  # the turn of what is no entry: before all others


def entries(messages: DataFrame) -> DataFrame:
    """One row per prose message, call and result: conv_id, turn, k, role, kind, call_id, tool, arguments, content, after.

    A null turn counts as -1 and a null role as "unknown". Text that fails to parse, or that names no call, is prose.
    """
    base = messages.select("conv_id", F.coalesce(F.col("turn").cast("long"), F.lit(-1)).alias("turn"), F.coalesce("role", F.lit("unknown")).alias("role"), "text")
    body = F.when(F.col("role").isin("assistant", "tool") & F.startswith(F.ltrim("text"), F.lit("{")), F.col("text"))
    base = base.withColumn("calls", F.when(F.col("role") == "assistant", F.from_json(F.get_json_object(body, "$.tool_calls"), "array<string>")))
    base = base.withColumn("answers", F.when(F.col("role") == "tool", F.get_json_object(body, "$.tool_call_id")))
    none, no_list = F.lit(None).cast("string"), F.array().cast("array<string>")
    is_call = F.coalesce(F.size("calls") > 0, F.lit(False))
    calls = base.where(is_call).select("conv_id", "turn", "role", F.posexplode("calls").alias("k", "c"))
    calls = calls.select("conv_id", "turn", F.col("k").cast("long").alias("k"), "role", F.lit("call").alias("kind"), F.get_json_object("c", "$.id").alias("call_id"), F.get_json_object("c", "$.name").alias("tool"), F.get_json_object("c", "$.arguments").alias("arguments"), none.alias("content"), F.coalesce(F.from_json(F.get_json_object("c", "$.after"), "array<string>"), no_list).alias("after"))
    # k tells repeated rows of a turn apart by what they say
    k = F.lit(0).cast("long")
    results = base.where(F.col("answers").isNotNull()).select("conv_id", "turn", k.alias("k"), "role", F.lit("result").alias("kind"), F.col("answers").alias("call_id"), none.alias("tool"), none.alias("arguments"), F.get_json_object("text", "$.content").alias("content"), no_list.alias("after"))
    prose = base.where(~is_call & F.col("answers").isNull()).select("conv_id", "turn", k.alias("k"), "role", F.lit("text").alias("kind"), none.alias("call_id"), none.alias("tool"), none.alias("arguments"), F.col("text").alias("content"), no_list.alias("after"))
    return calls.union(results).union(prose)


def violations(schemas: Schemas) -> Column:
    """Sorted complaints about `arguments` (JSON text) of `tool`; empty if they satisfy its schema."""
    value = F.try_parse_json("arguments")
    keys = F.map_keys(F.from_json("arguments", "map<string,string>"))
    out = F.when(value.isNull() | keys.isNull(), F.array(F.lit("not an object")))
    known = F.array(*(F.lit(t) for t in schemas)).cast("array<string>")
    out = out.when(F.col("tool").isNull() | ~F.array_contains(known, F.coalesce("tool", F.lit(""))), F.array(F.lit("unknown tool")))
    for tool, wanted in schemas.items():
        said = [F.transform(F.array_except(keys, F.array(*(F.lit(a) for a in wanted)).cast("array<string>")), lambda a: F.concat(F.lit("unexpected "), a))]
        for name, rule in wanted.items():
            own = F.try_variant_get(value, f"$['{name}']", "variant")
            kind = F.schema_of_variant(own)
            wrong = ~kind.rlike(f"^({TYPE_NAMES[rule.get('type', 'string')]})$")
            missing = F.when(~F.array_contains(keys, name), F.lit(f"missing {name}")) if rule.get("required") else F.lit(None)
            bad = F.when(F.array_contains(keys, name) & wrong, F.lit(f"not {rule['type']} {name}")) if "type" in rule else F.lit(None)
            odd = F.when(F.array_contains(keys, name) & ~F.try_variant_get(value, f"$['{name}']", "string").isin(*map(str, rule["enum"])), F.lit(f"not allowed {name}")) if rule.get("enum") else F.lit(None)
            said.append(F.array_compact(F.array(missing, bad, odd).cast("array<string>")))
        out = out.when(F.col("tool") == tool, F.concat(*said))
    return F.sort_array(out)


def ordered(rows: DataFrame, edges: DataFrame) -> DataFrame:
    """rows (conv_id, node, ...) with place (turn, k, depth) and cyclic: sorting by place is a topological order that keeps
    to the transcript where it can.

    node is struct(turn, k, of); of is "" for entries, and names what stands between an entry and the many it waits for.
    edges(conv_id, node, on_node) say what must come earlier. First every node takes the latest turn and k among its own
    and those of all it depends on; this settles even in a cycle, whose members end at one place. Then the nodes of one
    place are peeled: those that wait for nobody there go first, the depth of the others follows, and what is never
    freed is in a cycle or behind one. Such entries are marked cyclic and keep their own place. Rounds touch only what
    has moved.
    """
    own = F.struct(F.col("node.turn").alias("turn"), F.col("node.k").alias("k"))
    none = rows.withColumns({"place": F.struct("node.turn", "node.k", F.lit(0).cast("long").alias("depth")), "cyclic": F.lit(False)})
    late = edges.where("struct(on_node.turn, on_node.k) >= struct(node.turn, node.k)")
    tangled = edges.join(late.select("conv_id").distinct(), "conv_id", "left_semi")
    tangled = materialise(tangled.distinct(), "chat-edges")
    if not tangled.limit(1).count():
        return none
    ends = tangled.select("conv_id", "node").union(tangled.select("conv_id", "on_node")).distinct()
    places = materialise(ends.withColumns({"at": own, "moved": F.lit(True)}), "chat-places")
    while True:
        fresh = places.where("moved").select("conv_id", F.col("node").alias("on_node"), F.col("at").alias("far"))
        pushed = tangled.join(fresh, ["conv_id", "on_node"]).groupBy("conv_id", "node").agg(F.max("far").alias("far"))
        after = places.drop("moved").join(pushed, ["conv_id", "node"], "left").withColumn("moved", F.coalesce(F.col("far") > F.col("at"), F.lit(False)))
        after = materialise(after.withColumn("at", F.greatest("at", F.coalesce("far", "at"))).drop("far"), "chat-places")
        places = after
        if not after.where("moved").limit(1).count():
            break
    places = places.drop("moved")
    # what a node waits for at its own place, if it had to move there or stands there with its cause
    beside = tangled.join(places, ["conv_id", "node"]).join(places.select("conv_id", F.col("node").alias("on_node"), F.col("at").alias("on_at")), ["conv_id", "on_node"])
    open_ = materialise(beside.where("at = on_at").select("conv_id", "node", "on_node"), "chat-open")
    waiting = materialise(open_.select("conv_id", "node").distinct(), "chat-waiting")
    free = open_.select("conv_id", F.col("on_node").alias("node")).distinct().join(waiting, ["conv_id", "node"], "left_anti")
    depths = freed = materialise(free.withColumn("depth", F.lit(0).cast("long")), "chat-depths")
    while freed.limit(1).count():
        met = open_.join(freed.select("conv_id", F.col("node").alias("on_node"), "depth"), ["conv_id", "on_node"])
        # nodes of which everything they wait for has a depth now
        known = open_.join(met.select("conv_id", "node").distinct(), ["conv_id", "node"], "left_semi").join(depths.select("conv_id", F.col("node").alias("on_node"), "depth"), ["conv_id", "on_node"], "left")
        full = known.groupBy("conv_id", "node").agg(F.count("*").alias("n"), F.count("depth").alias("have"), (F.max("depth") + 1).alias("depth")).where("n = have")
        freed = materialise(full.select("conv_id", "node", "depth"), "chat-freed")
        depths = depths.union(freed)
    stuck = waiting.join(depths, ["conv_id", "node"], "left_anti").withColumn("stuck", F.lit(True))
    found = places.join(depths, ["conv_id", "node"], "left").join(stuck, ["conv_id", "node"], "left")
    found = materialise(found.select("conv_id", "node", F.col("at").alias("__at"), F.col("depth").alias("__depth"), F.col("stuck").alias("__stuck")), "chat-found")
    joined = rows.join(found, ["conv_id", "node"], "left")
    cyclic = F.coalesce("__stuck", F.lit(False))
    at = F.when(cyclic | F.col("__at").isNull(), own).otherwise(F.col("__at"))
    place = F.struct(at["turn"].alias("turn"), at["k"].alias("k"), F.when(cyclic, F.lit(0)).otherwise(F.coalesce("__depth", F.lit(0))).cast("long").alias("depth"))
    return joined.withColumns({"place": place, "cyclic": cyclic}).drop("__at", "__depth", "__stuck")


def link(rows: DataFrame, schemas: Schemas) -> DataFrame:
    """Every entry with its place, status and canonical JSON: conv_id, turn, k, place_turn, place_k, depth, role, kind, call_id, n_results, status, json.

    status: ok, or of a call `unanswered`, `duplicate` (an earlier call has its identifier), `invalid: ...` (what its
    schema finds) or `cyclic`; of a result `orphan`. Entries without a conversation or identifier link to nothing.
    Every input entry is returned, repeated ones too: of calls that are alike in everything, all but one are duplicates.
    An empty table gives an empty result.
    """
    rows = materialise(rows.withColumn("row", F.monotonically_increasing_id()), "chat-rows")
    node = lambda of="": F.struct("turn", "k", F.lit(of).alias("of"))
    calls = rows.where("kind = 'call' and call_id is not null").groupBy("conv_id", "call_id").agg(F.min(F.struct("turn", "k", "row")).alias("at"))
    results = rows.where("kind = 'result' and call_id is not null").groupBy("conv_id", "call_id").agg(F.count("*").alias("n_results"))
    known = materialise(calls.join(results, ["conv_id", "call_id"], "left"), "chat-calls")
    linked = materialise(rows.join(known, ["conv_id", "call_id"], "left").withColumn("node", node()), "chat-linked")
    call_node = F.struct(F.col("at.turn").alias("turn"), F.col("at.k").alias("k"), F.lit("").alias("of"))
    # all answers to a call stand behind one node of their own, so that those who wait for them need one edge each
    answers = F.struct(F.lit(FAR).alias("turn"), F.lit(0).cast("long").alias("k"), F.col("call_id").alias("of"))
    answered = linked.where("kind = 'result' and at is not null")
    on_call = answered.select("conv_id", "node", call_node.alias("on_node"))
    wait = linked.where("kind = 'call' and size(after) > 0").select("conv_id", "node", F.explode("after").alias("call_id")).join(known, ["conv_id", "call_id"])
    wait = materialise(wait.select("conv_id", "node", "call_id", "n_results", call_node.alias("on_call")), "chat-wait")
    behind = answered.join(wait.select("conv_id", "call_id").distinct(), ["conv_id", "call_id"], "left_semi").select("conv_id", answers.alias("node"), F.col("node").alias("on_node"))
    edges = on_call.union(wait.select("conv_id", "node", F.col("on_call").alias("on_node"))).union(behind).union(wait.where("n_results > 0").select("conv_id", "node", answers.alias("on_node")))
    placed = ordered(linked, edges).withColumn("said", F.when(F.col("kind") == "call", violations(schemas)))
    first = F.col("at.row") == F.col("row")
    status = F.when((F.col("kind") == "result") & F.col("at").isNull(), "orphan").when(F.col("cyclic"), "cyclic").when(F.col("kind") != "call", "ok")
    status = status.when(F.size("said") > 0, F.concat(F.lit("invalid: "), F.array_join("said", ", "))).when(~F.coalesce(first, F.lit(False)), "duplicate")
    status = status.when(F.col("n_results").isNull(), "unanswered").otherwise("ok")
    line = F.to_json(F.struct(F.try_parse_json("arguments").alias("arguments"), F.col("call_id").alias("call_id"), F.col("content").alias("content"), F.col("role").alias("role"), F.col("tool").alias("tool"), F.col("kind").alias("type")))
    return placed.select(*KEY, F.col("place.turn").alias("place_turn"), F.col("place.k").alias("place_k"), F.col("place.depth").alias("depth"), "role", "kind", "call_id", F.coalesce("n_results", F.lit(0)).alias("n_results"), status.alias("status"), line.alias("json"))


def exchanges(conversations: DataFrame) -> DataFrame:
    """Plain conversations as entries: what a user says is a call of `reply`, and what the assistant says is the result of
    the call one turn earlier. Other roles are prose. A call waits for the answer to the call before it, but the first of
    every two pairs of turns (turns 0, 4, 8 and so on) waits for the answer to the second one instead, so the ordering
    has something to do in every conversation of four turns or more.

    A null turn counts as -1, a null role as "unknown"; a call without text lacks its prompt. Repeated rows are entries
    of their own; of equal turns the answer goes to the first. An empty table gives an empty result.
    """
    turn = F.coalesce(F.col("turn").cast("long"), F.lit(-1))
    base = conversations.select("conv_id", turn.alias("turn"), F.coalesce("role", F.lit("unknown")).alias("role"), "text")
    kind = F.when(F.col("role") == "user", "call").when(F.col("role") == "assistant", "result").otherwise("text")
    at = lambda t: F.concat(F.lit("turn-"), t.cast("string"))
    is_call = F.col("kind") == "call"
    base = base.withColumn("kind", kind)
    return base.select(
        "conv_id", "turn", F.lit(0).cast("long").alias("k"), "role", "kind",
        F.when(is_call, at(F.col("turn"))).when(F.col("kind") == "result", at(F.col("turn") - 1)).alias("call_id"), F.when(is_call, "reply").alias("tool"),
        F.when(is_call, F.to_json(F.struct(F.col("turn"), F.col("text").alias("prompt")))).alias("arguments"), F.when(~is_call, F.col("text")).alias("content"),
        F.when(is_call & (F.col("turn") % 4 == 0), F.array(at(F.col("turn") + 2))).when(is_call & (F.col("turn") % 4 != 2), F.array(at(F.col("turn") - 2))).otherwise(F.array().cast("array<string>")).alias("after"),
    )


REPLY: Schemas = {"reply": {"prompt": {"type": "string", "required": True}, "turn": {"type": "integer", "required": True}}}


def op1_tool_calls(spark: SparkSession, sf_dir: str) -> DataFrame:
    return link(exchanges(table(spark, sf_dir, "conversations", "conv_id", "turn", "role", "text")), REPLY)


OP1_SQL = r"""
with e as (
  select conv_id, coalesce(turn, -1) as turn, coalesce(role, 'unknown') as role, text,
         case role when 'user' then 'call' when 'assistant' then 'result' else 'text' end as kind
  from conversations
), n as (
  select *, case kind when 'call' then turn when 'result' then turn - 1 end as base, case kind when 'call' then 'turn-' || turn when 'result' then 'turn-' || (turn - 1) end as call_id from e
), calls as (select conv_id, call_id, min(turn) as first_turn from n where kind = 'call' group by all),
results as (select conv_id, call_id, count(*) as n_results from n where kind = 'result' group by all)
select n.conv_id, n.turn, 0::bigint as k, case when moved then base + 2 + late else n.turn end as place_turn, 0::bigint as place_k,
       case when not moved then 0 when kind = 'call' then 1 + late else 2 + late end::bigint as depth, role, kind, n.call_id,
       case when calls.call_id is null then 0 else coalesce(n_results, 0) end as n_results,
       case when kind = 'result' and calls.call_id is null then 'orphan' when kind <> 'call' then 'ok'
            when text is null then 'invalid: missing prompt' when n_results is null then 'unanswered' else 'ok' end as status,
       case kind
         when 'call' then '{"arguments":{' || case when text is null then '' else '"prompt":' || to_json(text) || ',' end || '"turn":' || n.turn || '},"call_id":' || to_json(n.call_id) || ',"role":' || to_json(role) || ',"tool":"reply","type":"call"}'
         when 'result' then '{"call_id":' || to_json(n.call_id) || case when text is null then '' else ',"content":' || to_json(text) end || ',"role":' || to_json(role) || ',"type":"result"}'
         else '{' || case when text is null then '' else '"content":' || to_json(text) || ',' end || '"role":' || to_json(role) || ',"type":"text"}' end as json
from (select n.*, calls.call_id is not null and base % 4 = 0 and later.call_id is not null as moved, case when answer.call_id is null then 0 else 1 end as late
      from n left join calls on n.conv_id = calls.conv_id and n.call_id = calls.call_id
      left join calls later on later.conv_id = n.conv_id and later.call_id = 'turn-' || (base + 2)
      left join results answer on answer.conv_id = n.conv_id and answer.call_id = 'turn-' || (base + 2)) n
left join calls on n.conv_id = calls.conv_id and n.call_id = calls.call_id left join results on n.conv_id = results.conv_id and n.call_id = results.call_id
"""
