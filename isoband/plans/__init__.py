"""Planning and driving of progressive joins."""
