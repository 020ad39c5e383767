"""Training-data operators: near-dedup, token files, LM scoring, fingerprints,
source mixing, quality rules, chat formatting, token counts, URL filters and
sequence packing.  Nothing outside this subpackage imports it."""
