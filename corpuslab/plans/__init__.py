"""The experiment workloads as queries, with the SQL that checks them."""

from corpuslab.plans import compiled, database, probing, streams, surface

MODULES = (database, compiled, probing, streams, surface)
QUERIES = {k: q for m in MODULES for k, q in m.QUERIES.items()}
ORACLE_SQL = {k: s for m in MODULES for k, s in m.ORACLE_SQL.items()}
