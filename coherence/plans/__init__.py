"""Choice of physical strategy."""
