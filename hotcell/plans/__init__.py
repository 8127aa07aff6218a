"""Workloads, the engine that orders the steps of a query, batch replays, and the ledger of costs."""
