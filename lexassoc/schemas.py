"""Fixed schemas of the engine's tables; nothing is inferred."""

from __future__ import annotations

FIELDS = "doc_id bigint, field_no int, lang string, source string, text string"
SEGMENTS = "units array<string>, mult bigint"
TOKENS = "s1 bigint, s2 bigint, pos int, unit string, morphs int, mult bigint"
ASSOCIATIONS = "step int, x string, y string, luc string, assoc bigint, score double, morphs int"
CANDIDATES = "luc string, left string, right string, score double, couple_freq bigint, nb bigint, n_morphs int, n_graphies int, first_step int"
RANKED = CANDIDATES + ", raw_rank bigint, anchor_rank bigint, post_key string, rank bigint"
ANSWERS = "luc string, q1 boolean, q2 boolean"
GOLD_NODES = "tree_id bigint, node_id int, parent_id int, ord int, surface string, is_leaf boolean, compositional boolean, referential boolean"
DELIMITERS = "lang string, token string, class string, rule string"
