"""Reading tables and text notation, and deriving the experiments' collections."""
