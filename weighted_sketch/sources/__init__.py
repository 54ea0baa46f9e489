"""Element relations on tables, generated streams, and stored sketches."""
