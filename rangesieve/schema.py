"""Tables of the engine; every function takes and returns DataFrames of these shapes."""

KEYS = "shard int, k bigint"
SEGMENTS = "shard int, seg_id bigint, beg bigint, end bigint, n_keys bigint, n_inner bigint, alpha bigint, offset bigint"
POSITIONS = "shard int, pos bigint, cnt bigint"
BATCHES = "shard int, batch_id bigint, first_pos bigint, last_pos bigint, n int, pos array<bigint>"
QUERIES = "qid bigint, l bigint, r bigint"
ANSWERS = "qid bigint, maybe boolean, reason string"
CHANGES = "seq bigint, op string, k bigint"

DOMAIN_BITS = 62  # keys lie in [-2^61, 2^61): any difference of two fits a signed 64-bit integer
KCOST = 192  # bits for one segment: two boundaries and a scale, 64 bits each
KCOST_HYBRID, KMETA = 129, 64  # two boundaries and a type bit; the scale of a learned segment
KCOST_ADJOINED = 128
BETA = 64  # set positions in a batch
HEAD = 64  # bits for the first position of a batch
BUDGETS = (8, 10, 12, 14, 16, 18)
