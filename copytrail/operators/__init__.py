"""Operators on the relations of a store: layers, ledger, traces, replicas, roll-ups."""
