"""Table-level building blocks: cells, samples, candidate spaces, belief fitting."""
