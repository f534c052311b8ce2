"""The event stream: windows, late data, and statistics kept fresh."""
