"""Training-data operators; nothing else in the library imports this subpackage."""

from solenoid.llm import decontamination, languages, licenses, line_dedup, mixing, near_duplicates, quality, repeats, sharding, token_files

MODULES = (near_duplicates, languages, token_files, line_dedup, mixing, sharding, repeats, licenses, decontamination, quality)
QUERIES = {k: f for m in MODULES for k, f in m.QUERIES.items()}
ORACLES = {k: s for m in MODULES for k, s in m.ORACLES.items()}
