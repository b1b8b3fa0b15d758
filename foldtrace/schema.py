"""Schemas of the engine's tables."""

from __future__ import annotations

PARAM = "struct<pos:int,name:string,kind:string,dir:string,val:string>"
CALLS = f"rank bigint, seq bigint, tid_raw string, func string, params array<{PARAM}>, t_start_us bigint, dur double"
BODY = "array<struct<sym:bigint,rep:bigint>>"
RULES = f"scope string, rule_id int, body {BODY}"
GRAMMARS = "rank bigint, grammar binary, n_calls bigint, peak bigint"

#: Kinds of parameters; object handles are "handle:" and their type.
RANK_KINDS = ("rank",)
RELATIVE_KINDS = ("rank", "tag", "color", "key")
#: Values of rank-typed parameters that name no process.
SENTINELS = ("null_peer", "any_peer")
