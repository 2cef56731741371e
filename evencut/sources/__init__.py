"""Tables in and out, and stored splitter sets."""
