"""Row-level operators: placement, primitives, redistribution, and the joins."""
