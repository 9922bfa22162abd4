"""Find related files in very large collections by the content-defined chunks they share."""
