"""Where rows come from and where intermediate rows are kept."""
