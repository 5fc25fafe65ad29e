"""Running plans, decomposable aggregates, audits and load measures."""
