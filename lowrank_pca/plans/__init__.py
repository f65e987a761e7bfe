"""Choice of engine and layout from sizes."""
