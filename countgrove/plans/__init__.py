"""SQL that must give what the engine gives, written independently of it; and a look at physical plans."""
