"""How a join is laid out: placement, split tables, memory, overflow, filters, choice of method, ledgers."""
