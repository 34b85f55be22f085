"""Join strategies with their ledgers, counters and relational helpers."""
