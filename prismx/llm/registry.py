"""The queries of this subpackage, by name, and the SQL of those that SQL can express."""

from __future__ import annotations

from . import ann, bpe, decontaminate, html, licenses, linededup, rans, sharding, simhash, toxicity

MODULES = [simhash, html, toxicity, linededup, rans, ann, decontaminate, sharding, bpe, licenses]

QUERIES = {name: f for m in MODULES for name, f in m.QUERIES.items()}
SQL = {name: sql for m in MODULES for name, sql in getattr(m, "SQL", {}).items()}
