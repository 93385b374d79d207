"""Measures: the ledger of received tuples, balance, savings, sweeps and run times."""
