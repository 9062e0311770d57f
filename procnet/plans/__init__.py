"""Planning: which rows go to which process, the cost ledger, the theory, and the catalogue of queries."""
