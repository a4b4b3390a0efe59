"""Normal form, implication, reuse and rewriting of preparation queries."""
