"""Tables: reading, writing, storing runs."""
