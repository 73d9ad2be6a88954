"""Tables, training views, and what is written between passes."""
