"""Reading the tables, saving and loading synopses."""
