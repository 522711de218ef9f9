"""Continuous foreign-key joins of event streams on Spark: a sharded claim ledger,
retries with back-off, tiered primary lookup, audit and repair, and deterministic
models of commits, sites and losses with their measures and baselines."""
