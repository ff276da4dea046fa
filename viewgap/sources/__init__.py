"""Tables, the series made from them, and generated series."""
