"""Choice of access path, and checks of physical plans."""
