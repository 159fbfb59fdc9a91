"""Schemas of the engine's tables."""

from __future__ import annotations

#: A transaction: an id and a sorted set of items (strings, or codes of a dictionary).
TRANSACTIONS = "tid bigint, items array<string>"
DICTIONARY = "code int, item string, cnt bigint"
EXACT_ITEMSETS = "items array<string>, cnt bigint, freq double"
VOTED_ITEMSETS = "items array<string>, freq_est double, lo double, hi double, votes int"
EXACT_RULES = "antecedent array<string>, consequent array<string>, freq double, conf double"
VOTED_RULES = "antecedent array<string>, consequent array<string>, freq_est double, f_lo double, f_hi double, conf_est double, c_lo double, c_hi double, votes int"
EVENTS = "event_id bigint, ts timestamp, user_id bigint, event_type string, value double, props string"
