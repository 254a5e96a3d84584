"""Source datasets: which files a plain read stands for, how they changed, and versioned ones with a commit log."""
