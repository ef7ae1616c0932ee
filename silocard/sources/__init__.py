"""Tables, fixtures derived from them, and sinks for encoded sets."""
