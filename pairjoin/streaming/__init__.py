"""Event streams and continuous assignment."""
