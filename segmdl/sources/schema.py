"""Declared schemas of the tables that operators exchange."""

SEQUENCES = "corpus string, seq_id bigint, text string, fixed array<int>, gold array<int>, weight bigint, left_halo string, right_halo string"
GRAMS = "corpus string, len int, gram string, cnt bigint"
NGRAMS = "corpus string, n int, side string, ctx string, sym string, cnt bigint"
ENTROPY = "corpus string, n int, side string, ctx string, total bigint, branches bigint, h double, h_q bigint"
GAP_SCORES = "corpus string, seq_id bigint, gap int, h_q bigint"
SCORED = "corpus string, seq_id bigint, text string, fixed array<int>, gold array<int>, weight bigint, scores array<bigint>"
SEGMENTED = "corpus string, seq_id bigint, text string, fixed array<int>, gold array<int>, weight bigint, cuts array<int>"
LEXICON = "corpus string, word string, cnt bigint"
DL = "corpus string, n_tokens bigint, n_types bigint, lex_chars bigint, n_syms bigint, text_bits double, lex_bits double, dl_code double"
TRACE = "corpus string, stage string, step int, beta_q bigint, dl double, accepted boolean"
EDITS = "corpus string, kind string, word string, left string, right string, occ bigint, delta double, round int, accepted boolean"
SCORES = "corpus string, unit string, correct bigint, output bigint, gold bigint, precision double, recall double, f double"
