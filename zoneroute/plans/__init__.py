"""Choice of the physical strategy and the user-facing router."""
