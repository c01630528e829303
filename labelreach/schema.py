"""Fixed schemas of the engine."""

RAW_EDGES = "src bigint, dst bigint, label string"
EDGES = "src bigint, dst bigint, phi array<bigint>"
CODES = "label string, bit int"
LAYERS = "v bigint, layer int"
QUERIES = "qid bigint, s bigint, t bigint, delta bigint"
ANSWERS = "qid bigint, s bigint, t bigint, delta bigint, reachable boolean"
#: Labels that a bit mask in a bigint can hold with room for the sign; beyond it the wide masks serve.
MAX_LABELS = 62
#: Labels that wide masks are built for: the dictionary is broadcast, and an edge carries a word for 62 of them.
MAX_WIDE_LABELS = 62 * 64
