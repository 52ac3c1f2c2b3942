"""The small labelled table of the HTML classifier: short invented pages whose main blocks carry ``data-keep``."""

LABELLED_PAGES = (
    # an article element between menu, advert and footer
    """<html><head><title>Harvest report</title><style>p{}</style></head><body><nav><ul><li><a href="/">Home</a></li><li><a href="/n">News</a></li>
    <li><a href="/s">Sport</a></li></ul></nav><div class="ad">Buy two pairs of boots and get the third free today.</div>
    <article data-keep><h1>Harvest report for the northern valley</h1><p>Farmers in the northern valley brought in the grain two weeks early.</p>
    <p>Good.</p><p>The dry spring had worried many of them, yet rain in May filled the reservoirs and the yield was the best in nine years,
    as the <a href="/u">union</a> said on Monday.</p><p>Prices may still fall.</p></article><footer>&copy; valley.example &middot; All rights reserved by the owners.</footer></body></html>""",
    # the same, cut off inside the article
    """<html><body><nav><ul><li><a href="/a">Start</a></li><li><a href="/b">Map</a></li></ul></nav><div class="ad">Cheap flights to sunny places.</div>
    <article data-keep><h1>A bridge for the old town</h1><p><b>The council voted late in the evening.<br><p>Seven of nine members were in favour of the new
    bridge over the river.</p><p>Work begins in</article></body></html>""",
    # header, notice, sidebar, form and comments around a main element
    """<html><body><header><a href="/">The Daily Lamp</a><p>Independent since 1954</p></header><div class="notice">We have changed our terms of service, please read them.</div>
    <main data-keep><h1>Why lamps flicker</h1><p>Lamps flicker when the voltage of the grid drops for a short time, for instance when a large motor starts nearby.</p>
    <ul><li>Check the plug</li><li>Check the fuse</li></ul><h2>What to do</h2><p>Call an electrician if it happens every evening at the same hour.</p></main>
    <aside><h3>Most read</h3><ul><li><a href="/1">Ten ways to save power</a></li><li><a href="/2">A night without light</a></li></ul><p>Our weekly letter brings stories to you.</p></aside>
    <form><label>Your address</label><p>We never pass it on to anyone else.</p></form>
    <section class="comments"><h3>Comments</h3><p>I had this for years until my neighbour sold his old saw, thanks for the explanation.</p><p>Nonsense!</p></section>
    <footer><p>Imprint and contact of the publisher in the capital.</p></footer></body></html>""",
    # plain divisions without names
    """<html><body><div><a href="/">Home</a> <a href="/x">Archive</a> <a href="/y">About</a></div><div data-keep><h1>Notes on glue</h1></div>
    <div data-keep><p>Bone glue was boiled from hides and bones for many centuries and held furniture together well as long as it stayed dry.</p>
    <p>It softens with heat, so that repairs are easy for anyone who has a kettle and some patience.</p></div>
    <div><a href="/p">Previous</a> | <a href="/n">Next</a></div><div>Copyright by the glue friends</div></body></html>""",
    """<html><body><table><tr><td><a href="/1">One</a></td><td><a href="/2">Two</a></td></tr></table>
    <p data-keep>The ferry leaves the harbour at six in the morning and returns at dusk, weather permitting, on every day but Sunday.</p>
    <p data-keep>Tickets are sold on board by the mate, who takes coins only and gives no change to late passengers.</p>
    <p><a href="/t">Timetable</a> <a href="/f">Fares</a></p><p>Copyright of the ferry line</p></body></html>""",
    # named divisions
    """<html><body><div id="header"><p>Garden club of the lower town</p></div><div id="menu"><a href="/">Home</a> <a href="/c">Calendar</a></div>
    <div id="sidebar"><p>Next meeting on the first Tuesday in the back room of the inn, guests are welcome.</p></div>
    <div id="content"><div data-keep><h2>Pruning roses</h2><p>Cut the shoots above an outward bud in late winter, when the worst frost is over and the buds begin to swell.</p>
    <p>Use clean shears.</p><blockquote>Better a week late than a week early.</blockquote></div></div>
    <div class="related"><p>You may also like our long page on the lives of tulips in pots.</p></div><div id="footer"><p>The club was founded by nine neighbours.</p></div></body></html>""",
    """<html><body><div class="cookie-banner"><p>This site uses cookies to give you the best experience there is. By reading on you agree.</p></div>
    <div class="breadcrumbs"><a href="/">Home</a> &gt; <a href="/r">Recipes</a> &gt; Soups</div>
    <article class="post" data-keep><header><h1>Barley soup</h1><p>By the cook of the house</p></header><p>Soak the barley over night, then simmer it with carrots and a bay leaf for an hour.</p>
    <ol><li>Chop.</li><li>Stir.</li></ol><p>Serve hot.</p></article>
    <div class="share"><a href="/s">Share</a> this page with friends</div><div id="comments"><ol><li><p>Lovely soup, my children asked for more of it at once.</p></li><li><p>Too salty.</p></li></ol></div>
    <div class="newsletter"><p>Sign up for a new soup in every week of the year.</p></div></body></html>""",
    # comments and forms inside the article element
    """<html><body><div role="navigation"><a href="/">Top</a></div><article><div data-keep><h1>The clock tower</h1><p>The clock in the tower has stood still since the storm, and nobody in the town knows how to mend it.</p>
    <p>Its maker died long ago.</p></div><aside><p>Advertisement: new clocks at half the price until Friday.</p></aside><form><p>Write to the mayor about it here.</p></form>
    <section class="comments"><p>My grandfather wound it every week when he was young and strong.</p></section></article><div role="contentinfo"><p>Town office, open on weekdays from nine to noon.</p></div></body></html>""",
    # link lists and short pages
    """<html><body><main><div data-keep><h1>Lost</h1><p>Nothing here.</p></div></main><footer><p>Short imprint.</p></footer></body></html>""",
    """<html><body><ul><li><a href="/a">Alpha</a></li><li><a href="/b">Beta</a></li><li><a href="/c">Gamma</a></li></ul><div class="sponsor">A word from the friends who pay for all this.</div>
    <article data-keep><p>One.</p><p>Two.</p><p>The third paragraph is a little longer than the two before it were.</p><h2>See also</h2><p><a href="/d">A longer text about the same matter</a></p></article></body></html>""",
    """<html><body><p data-keep>A page may be nothing but one paragraph of running text, written by hand many years ago and never touched again since.</p></body></html>""",
    """<html><body><div class="promo"><p>Only today: three for two on all the books in our shop.</p></div><h1 data-keep>Snow in April</h1>
    <p data-keep>Late snow closed the pass for two days and the buses had to take the long way round by the lake.</p><p data-keep>Nobody was hurt in the many small accidents that the police counted.</p>
    <div class="tags"><a href="/w">weather</a> <a href="/t">traffic</a></div><div class="login"><p>Log in to write what you think of this.</p></div></body></html>""",
    # names on the page and the article that only sound like parts of a frame
    """<html class="no-js header-fixed"><body class="has-sidebar single comments-open"><div id="page" class="site"><div class="site-header"><p>The harbour post, since the year of the flood</p></div>
    <article class="post comments-open tag-list" id="post-12" data-keep><h1>New crane in the harbour</h1><p>The new crane lifts forty tons and needs only one man to run it, the port says.</p><p>It is green.</p>
    <ul><li><a href="/c">Cranes</a></li><li><a href="/p">Port history</a></li><li>Ships</li></ul><p>More in the <a href="/log">port log of the year</a> by the harbour master.</p><p>The old one goes to a museum.</p></article>
    <div class="widget-area"><h2>Latest</h2><p>Seven ships came in last week and all but one have left again since then.</p></div><div class="site-footer"><p>Powered by steam and the goodwill of readers.</p></div></div></body></html>""",
    """<html><body class="page-template sidebar-right"><div class="share-prices"><article data-keep><h1>Prices rise</h1><p>Grain and oil went up by a tenth this week, and brokers expect more of it.</p><ul><li><a href="/g">Grain</a></li><li><a href="/o">Oil</a></li></ul>
    <p>See <a href="/t">the full table of prices</a></p><p>Trading ends at five.</p></article></div><div class="sidebar"><p>Brokers we trust are listed on the next page for those who pay.</p></div></body></html>""",
    # notices without a name
    """<html><body><div>We use cookies to make this site work. By reading on you accept our privacy terms.</div><div data-keep><h1>The long winter</h1><p>Ice lay on the lake until the first week of April, and carts crossed it as if it were a road.</p>
    <p>Fishermen cut holes.</p><p>When it broke at last the sound was heard in the next valley, <a href="/v">where people</a> came out to look.</p></div><div>Subscribe to our newsletter and agree to the terms.</div><div>Copyright of the lake friends, all rights reserved</div></body></html>""",
    """<html><body><p>This site needs your consent to cookies.</p><article data-keep><h2>Cookies for the feast</h2><p>Stir butter and sugar, add the flour and roll the dough out thinly before you cut it into stars.</p><p>Bake them.</p></article><p>Please accept the terms.</p><p>All rights reserved.</p></body></html>""",
    # lists, tables, links in the text of the article
    """<html><body><nav><a href="/">Start</a><a href="/all">All texts</a></nav><main data-keep><h1>What to bring</h1><ul><li>Boots</li><li><a href="/rope">Rope</a></li><li>A lamp with oil for two nights</li></ul><table><tr><td>Bread</td><td>two</td></tr><tr><td><a href="/s">Salt</a></td><td>one</td></tr></table>
    <p><a href="/m">Map of the caves</a></p><p>Go in pairs.</p></main><footer><a href="/i">Imprint</a></footer></body></html>""",
    """<html><body><header><div class="logo">The cave club</div><ul><li><a href="/">Home</a></li></ul></header><div id="main"><div class="entry" data-keep><h1>Down the shaft</h1><p>Four of us went down on Sunday and came up again on Monday with wet feet and good photographs.</p>
    <p>Read <a href="/1">part one of the tale</a> first</p><p>Next time we take more rope.</p></div><div class="comment-list"><p>I was there too, and it was wetter than you say in this text.</p></div></div><footer><p>Club of the lower caves</p></footer></body></html>""",
    # teasers in a sidebar are articles by tag only
    """<html><body><article data-keep><h1>Bees</h1><p>A hive holds some forty thousand bees in summer and a quarter of that in winter.</p><section><h2>Swarms</h2><p>They leave in May.</p></section></article>
    <aside><article><h3>Honey</h3><p>How honey is made in our own town by our own bees.</p></article></aside><div role="complementary"><p>Wax candles are sold in the shop at the gate.</p></div></body></html>""",
    """<html><body><div id="top-nav"><a href="/">Home</a><p>Weather today: dry and warm with wind from the west</p></div><div class="main-content" data-keep><h1>Wells</h1><p>The town has nine wells, three of them dry since the year the mill burned down.</p><p>One is salt.</p></div><div id="right-sidebar"><p>Drink more water, says the doctor of the town in our talk.</p></div></body></html>""",
    """<html><body><div class="header-nav"><a href="/">Home</a></div><section><h1 data-keep>Storm</h1><p data-keep>The storm took the roof of the barn and two of the three old limes by the church.</p><p data-keep><a href="/pic">Pictures of the damage</a> were taken by the teacher of the school.</p><p data-keep>Nobody slept.</p></section></body></html>""",
    # a short last paragraph behind one of links
    """<html><body><article data-keep><h1>Roads</h1><p>Three roads lead out of the town and all of them are closed while the bridges are mended.</p><p><a href="/a">Road one</a>, <a href="/b">road two</a>, and the third</p><p>Take the train.</p></article></body></html>""",
    """<html><body><div class="promo-box">Half price on all the lamps in our shop.</div><article data-keep><p><a href="/x">A note first</a></p><p>Fine.</p></article></body></html>""",
    # pages that end with the text
    """<html><body><div><a href="/">Home</a> <a href="/n">News</a></div><h1 data-keep>Fog</h1><p data-keep>Fog kept the boats in the harbour until noon, and the market had no fish at all.</p><p data-keep>It lifted when the wind turned to the east.</p></body></html>""",
    """<html><body><main data-keep><h2>Owls</h2><p>Owls fly without a sound because the edges of their feathers are soft and frayed.</p><p>Mice never hear them come.</p></main></body></html>""",
    """<html><body><div class="menu"><a href="/">Home</a></div><article data-keep><p>Read <a href="/1">what we wrote before</a></p><p>The rest of the tale follows here in a few words.</p></article></body></html>""",
    """<html><body><article data-keep><h1>Salt</h1><p>Salt came by mule over the pass, and the toll paid for the bridge.</p><p>See <a href="/p">the pass</a> too</p><p>The mules are gone, but the bridge still stands today.</p></article></body></html>""",
)
