"""Query sets, inference, reconciliation, cost, search and plan rewriting."""
