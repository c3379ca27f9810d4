"""Plan building blocks shared by operators, and tools that read physical plans."""
