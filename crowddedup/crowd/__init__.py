"""The crowd: simulated and replayed answers, the ledger of asked pairs, tasks and workers."""
